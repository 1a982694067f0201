"""Mixing sources to target weights by proportionate-fair scheduling.

A source is cut into blocks. The mix that is aimed at gives every source its
share of each moment: with weight w it has sent min(w * v, blocks) when the
common clock v has passed, and all sources together have filled one slot for
each block sent. When a source runs out, the clock goes faster and the others go
on at their relative weights. Block j of a source may not go out before the slot
in which that mix begins it and must be out by the slot in which the mix ends
it; taking among the released blocks the one with the earliest deadline meets
every deadline, because in any run of slots the mix itself has room for all
blocks that begin and end there. So every source is, after every slot, within
less than one block of the mix. Weights are taken as they are given, as whole
numbers in exact proportion, so nothing adds up however many slots there are.
The schedule is made on the driver in one pass over the blocks (not the
documents): every block costs the logarithm of the number of sources, and 16
bytes; it goes out in rows of ``CHUNK`` blocks of a source.

The order inside a source is a keyed shuffle. Ranks inside a source are found in
hash ranges with counted offsets, so a source of any size is spread over tasks.

Defined results: a null source is a source of its own; sources without a target
get the weight ``default``; sources of a weight of zero or less go out after all
others, in equal shares; repeated rows are placed each; an empty table gives no
rows; other columns stay.
"""

from __future__ import annotations

import heapq
from array import array
from bisect import bisect_left
from fractions import Fraction
from math import gcd, lcm

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

BLOCK_DOCS = 64
#: Blocks of a source in one row of the slot table.
CHUNK = 1024
#: Blocks of the slot table that may be broadcast (16 bytes each).
MOST_BROADCAST = 1_000_000


def whole_parts(weights: dict[str, float]) -> dict[str, int]:
    """Whole numbers in exactly the proportion of the weights; zero for a weight of zero or less."""
    exact = {s: max(Fraction(w), Fraction(0)) for s, w in weights.items()}
    scale = lcm(*[x.denominator for x in exact.values()])
    parts = {s: int(x * scale) for s, x in exact.items()}
    common = gcd(*parts.values()) or 1
    return {s: p // common for s, p in parts.items()}


class FluidMix:
    """The mix aimed at: a source with ``parts`` p has sent min(p * v, blocks) at clock v."""

    def __init__(self, blocks: dict[str, int], parts: dict[str, int]):
        ends = sorted((Fraction(n, parts[s]), s) for s, n in blocks.items())  # when a source runs out
        self.parts, self.ends = parts, [(blocks[s], parts[s]) for _, s in ends]
        self.near = [n / p for n, p in self.ends]
        sent, rate = 0, sum(parts[s] for s in blocks)
        self.spans = [(sent, rate)]  # blocks of sources that ran out, and parts of the others
        for n, p in self.ends:
            sent, rate = sent + n, rate - p
            self.spans.append((sent, rate))

    def slots(self, source: str, j: int) -> tuple[int, int]:
        """Slots filled, whole part and rest (0 or 1), when ``j`` blocks of the source are sent."""
        p = self.parts[source]
        k = bisect_left(self.near, j / p)  # near enough; the neighbours are compared exactly
        while k and j * self.ends[k - 1][1] <= self.ends[k - 1][0] * p:
            k -= 1
        while k < len(self.ends) and j * self.ends[k][1] > self.ends[k][0] * p:
            k += 1
        sent, rate = self.spans[k]
        whole, rest = divmod(rate * j, p)
        return sent + whole, int(rest > 0)


def fair_slots(blocks: dict[str, int], parts: dict[str, int], first: int = 0) -> dict[str, array]:
    """The slot, from ``first`` on, of every block of every source, earliest deadline first among those released."""
    mix, out = FluidMix(blocks, parts), {s: array("q") for s in blocks}
    waiting = [(0, s) for s in sorted(blocks)]  # (release, source)
    ready: list[tuple[int, str]] = []  # (deadline, source)
    for slot in range(sum(blocks.values())):
        while waiting and waiting[0][0] <= slot:
            s = heapq.heappop(waiting)[1]
            whole, rest = mix.slots(s, len(out[s]) + 1)
            heapq.heappush(ready, (whole + rest, s))
        due, s = heapq.heappop(ready)
        if due <= slot:
            raise AssertionError("a deadline was missed")
        out[s].append(first + slot)
        if len(out[s]) < blocks[s]:
            heapq.heappush(waiting, (mix.slots(s, len(out[s]))[0], s))
    return out


def schedule(blocks: dict[str, int], weights: dict[str, float]) -> dict[str, array]:
    """The slot of every block of every source; sources without weight follow the others."""
    parts = whole_parts({s: weights[s] for s in blocks})
    live = {s: n for s, n in blocks.items() if n > 0 and parts[s] > 0}
    last = {s: n for s, n in blocks.items() if n > 0 and parts[s] == 0}
    return fair_slots(live, {s: parts[s] for s in live}) | fair_slots(last, dict.fromkeys(last, 1), sum(live.values()))


def slot_table(spark: SparkSession, slots: dict[str, array], sizes: dict[str, int], block_docs: int) -> DataFrame:
    """(__hf_s, __hf_chunk, __hf_slots, __hf_starts): slots, and first places in the mix, of ``CHUNK`` blocks of a source in a row."""
    held = np.full(sum(map(len, slots.values())), block_docs, np.int64)
    for s, at in slots.items():
        held[at[-1]] = sizes[s] - (len(at) - 1) * block_docs  # the last block of a source may be short
    starts = np.cumsum(held) - held
    cuts = [(s, lo) for s, at in slots.items() for lo in range(0, len(at), CHUNK)]
    flat = np.concatenate([np.zeros(0, np.int64), *[np.frombuffer(at, np.int64) for at in slots.values()]])
    ends = pa.array(np.cumsum([0, *[min(CHUNK, len(slots[s]) - lo) for s, lo in cuts]]), pa.int32())
    columns = [pa.array([s for s, _ in cuts], pa.string()), pa.array([lo // CHUNK for _, lo in cuts], pa.int64())]
    columns += [pa.ListArray.from_arrays(ends, pa.array(x, pa.int64())) for x in (flat, starts[flat])]
    schema = "__hf_s string, __hf_chunk long, __hf_slots array<long>, __hf_starts array<long>"
    return spark.createDataFrame(pa.table(columns, names=["__hf_s", "__hf_chunk", "__hf_slots", "__hf_starts"]), schema)


def place(docs: DataFrame, weights: dict[str, float] | None = None, power: float = 0.5, default: float | None = None, block_docs: int = BLOCK_DOCS, seed: int = 7) -> DataFrame:
    """``docs`` with __hf_source, __hf_block, __hf_slot and __hf_position (0-based place in the mix).

    Without ``weights`` a source of n documents gets the weight n ** power.
    """
    spark = docs.sparkSession
    source = F.coalesce(F.concat(F.lit("="), F.col("source").cast("string")), F.lit("null"))
    total = docs.count()
    ranges = max(1, min(65_536, total // 256))
    spread = docs.withColumns({"__hf_source": source, "__hf_range": F.pmod(F.xxhash64(F.col("doc_id"), F.lit(seed)), F.lit(ranges)).cast("int")})
    counts = spread.groupBy("__hf_source", "__hf_range").agg(F.count("*").alias("__hf_n"))
    before = Window.partitionBy("__hf_source").orderBy("__hf_range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("__hf_source", "__hf_range", F.coalesce(F.sum("__hf_n").over(before), F.lit(0)).alias("__hf_before"))

    sizes = {r["__hf_source"]: r["n"] for r in counts.groupBy("__hf_source").agg(F.sum("__hf_n").alias("n")).collect()}  # a row for each source
    if weights is None:
        target = {s: n**power for s, n in sizes.items()}
    else:
        fallback = min((w for w in weights.values() if w > 0), default=1.0) if default is None else default
        target = {s: weights.get(s[1:] if s != "null" else None, fallback) for s in sizes}
    blocks = {s: -(-n // block_docs) for s, n in sizes.items()}
    slots = schedule(blocks, target)
    table = slot_table(spark, slots, sizes, block_docs)
    if sum(blocks.values()) <= MOST_BROADCAST:
        table = F.broadcast(table)

    inside = Window.partitionBy("__hf_source", "__hf_range").orderBy("doc_id", "__hf_tie")
    tie = F.xxhash64("text") if "text" in docs.columns else F.lit(0).cast("long")
    ranked = spread.withColumn("__hf_tie", tie).withColumn("__hf_row", F.row_number().over(inside) - 1).join(offsets, ["__hf_source", "__hf_range"])
    rank = F.col("__hf_before") + F.col("__hf_row")
    ranked = ranked.withColumns({"__hf_block": F.floor(rank / block_docs), "__hf_in": rank % block_docs})
    chunk = F.floor(F.col("__hf_block") / CHUNK)
    of_block = lambda c: F.get(F.col(c), (F.col("__hf_block") % CHUNK).cast("int"))
    placed = ranked.join(table, (F.col("__hf_source") == F.col("__hf_s")) & (chunk == F.col("__hf_chunk")))
    placed = placed.withColumns({"__hf_slot": of_block("__hf_slots"), "__hf_position": of_block("__hf_starts") + F.col("__hf_in")})
    return placed.select(*[F.col(f"`{c}`") for c in docs.columns], "__hf_source", "__hf_block", "__hf_slot", "__hf_position")


def mix_order(docs: DataFrame, **options) -> DataFrame:
    """(doc_id, source, block, slot, position), one row per document row."""
    got = place(docs.select("doc_id", "source"), **options)
    return got.select("doc_id", "source", F.col("__hf_block").alias("block"), F.col("__hf_slot").alias("slot"), F.col("__hf_position").alias("position"))


def mixed(docs: DataFrame, parts: int, **options) -> DataFrame:
    """``docs`` in mix order: ranges of the position one after the other, ascending inside."""
    got = place(docs, **options)
    return got.repartitionByRange(parts, "__hf_position").sortWithinPartitions("__hf_position").select(*[F.col(f"`{c}`") for c in docs.columns])
