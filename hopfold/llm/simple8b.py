"""Token ids in 64-bit words: a Simple-8b code with escapes, and its files.

A word holds a selector in its top four bits and as many ids as fit at one
width below it. An id of more than 60 bits is an escape: a word with selector 1,
then the id as a whole word. Every document starts at a word of its own, so a
block (about ``BLOCK`` ids, whole documents only) carries per-document word
offsets and the places of its escapes, and decodes with array operations.

Files are tables of blocks in the shared folder, written by Spark's own writer
(atomic, safe when executors are lost), one run of blocks for each range of the
document order. ``start`` of a document is the number of ids before it.

Defined results: null and empty texts have no ids but the end id; a null
``doc_id`` sorts first; repeated rows are encoded each; an empty table makes an
empty file set; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hopfold.llm.common import map_batches, new_path, part_count
from hopfold.llm.tokens import Encoder, encoder

END_ID = 2
BLOCK = 65_536
ESCAPE = 1
#: Ids in a word by selector; widths are what 60 bits leave for each. Fixed values of the code.
COUNTS = (240, 0, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1)
WIDTHS = tuple(0 if n in (240, 0) else 60 // n for n in COUNTS)
_TAKES = np.array([max(1, n) for n in COUNTS], np.int16)

BLOCK_SCHEMA = "part int, block int, part_start long, n_ids long, doc_ids array<long>, counts array<long>, offsets array<int>, escapes array<int>, words binary"


def _bits(ids: np.ndarray) -> np.ndarray:
    """Width of each id in bits, exact for all of 64 bits (the high half is looked at on its own where there is one)."""
    width = np.frexp((ids & np.uint64(0xFFFFFFFF)).astype(np.float64))[1]
    high = ids >> np.uint64(32)
    if high.any():
        width = np.where(high > 0, 32 + np.frexp(high.astype(np.float64))[1], width)
    return width.astype(np.uint8)


def _longest_run(ok: np.ndarray) -> int:
    return int(np.diff(np.flatnonzero(np.concatenate(([True], ~ok, [True])))).max()) - 1


def pack(ids: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(words, word offset of each document, word index of each escape) of consecutive documents."""
    ids = ids.astype(np.uint64, copy=False)
    n = len(ids)
    ends = np.cumsum(counts)
    if not n:
        return np.empty(0, np.uint64), np.zeros(len(counts), np.int32), np.empty(0, np.int32)
    left = np.minimum(np.repeat(ends, counts) - np.arange(n), COUNTS[0]).astype(np.uint8)
    bits = _bits(ids)
    best = np.full(n, ESCAPE, np.uint8)  # selector: an escape where not even one id fits
    widest = {1: bits}  # running maxima over 1, 2, 4 ... ids

    def over(k: int) -> np.ndarray:
        p = 1
        while 2 * p <= k:
            if 2 * p not in widest:
                w = widest[p]
                both = np.full(n, 255, np.uint8)
                both[: n - p] = np.maximum(w[: n - p], w[p:]) if n > p else 255
                widest[2 * p] = both
            p *= 2
        if p == k:
            return widest[p]
        w, out = widest[p], np.full(n, 255, np.uint8)
        shift = k - p
        if n > shift:
            out[: n - shift] = np.maximum(w[: n - shift], w[shift:])
        return out

    for selector in range(len(COUNTS) - 1, -1, -1):  # few wide ids first, then what holds more
        k, width = COUNTS[selector], WIDTHS[selector]
        if not k or (k > 4 and _longest_run(bits <= width) < k):
            continue
        np.copyto(best, np.uint8(selector), where=(over(k) <= width) & (left >= k))

    jump, starts, at = _TAKES[best].tolist(), [], 0
    push = starts.append
    while at < n:
        push(at)
        at += jump[at]
    first = np.array(starts)
    chosen = best[first]
    size = np.where(chosen == ESCAPE, 2, 1)
    place = np.cumsum(size) - size
    words = np.zeros(int(size.sum()), np.uint64)
    for selector in np.unique(chosen):
        rows = np.flatnonzero(chosen == selector)
        head = np.uint64(int(selector) << 60)
        if selector == ESCAPE:
            words[place[rows]] = head
            words[place[rows] + 1] = ids[first[rows]]
            continue
        value = np.full(len(rows), head)
        if WIDTHS[selector]:
            for j in range(COUNTS[selector]):
                value |= ids[first[rows] + j] << np.uint64(j * WIDTHS[selector])
        words[place[rows]] = value
    begin = np.searchsorted(first, ends - counts)
    offsets = np.append(place, len(words))[begin].astype(np.int32)
    return words, offsets, place[chosen == ESCAPE].astype(np.int32)


def unpack(words: np.ndarray, escapes: np.ndarray | None = None) -> np.ndarray:
    """All ids of a run of words."""
    raw = np.zeros(len(words), bool)
    if escapes is not None and len(escapes):
        raw[np.asarray(escapes) + 1] = True
    selector = (words >> np.uint64(60)).astype(np.int64)
    held = np.array(COUNTS)[selector]
    held[raw] = 1
    if escapes is not None and len(escapes):
        held[np.asarray(escapes)] = 0
    place = np.cumsum(held) - held
    out = np.zeros(int(held.sum()), np.uint64)
    out[place[raw]] = words[raw]
    for s in np.unique(selector[~raw]):
        width = WIDTHS[s]
        if not width:
            continue
        rows = np.flatnonzero((selector == s) & ~raw)
        mask = np.uint64((1 << width) - 1)
        for j in range(COUNTS[s]):
            out[place[rows] + j] = (words[rows] >> np.uint64(j * width)) & mask
    return out


def blocks(batches: Iterator[pa.RecordBatch], enc: Encoder, part: int = 0, end_id: int = END_ID) -> Iterator[pa.RecordBatch]:
    """The blocks of one range of documents, given as batches of (doc_id, text)."""
    held: list[tuple[pa.Array, np.ndarray, np.ndarray]] = []  # documents, their counts, their ids
    block = start = size = 0

    def closed() -> pa.RecordBatch:
        counts = np.concatenate([c for _, c, _ in held])
        words, offsets, escapes = pack(np.concatenate([x for _, _, x in held]), counts)
        docs = pa.concat_arrays([d for d, _, _ in held])
        return pa.RecordBatch.from_arrays(
            [
                pa.array([part], pa.int32()), pa.array([block], pa.int32()), pa.array([start], pa.int64()), pa.array([int(counts.sum())], pa.int64()),
                pa.ListArray.from_arrays(pa.array([0, len(docs)], pa.int32()), docs), pa.array([counts], pa.list_(pa.int64())), pa.array([offsets], pa.list_(pa.int32())),
                pa.array([escapes], pa.list_(pa.int32())), pa.array([words.astype("<u8").tobytes()], pa.binary()),
            ],
            names=["part", "block", "part_start", "n_ids", "doc_ids", "counts", "offsets", "escapes", "words"],
        )

    for batch in batches:
        row = 0
        for ids, counts in enc.columns(batch.column(1), end_id):
            docs = batch.column(0)[row : row + len(counts)]
            row += len(counts)
            upto, done = np.cumsum(counts), 0
            while done < len(counts):
                before = int(upto[done - 1]) if done else 0
                full = int(np.searchsorted(upto, before + BLOCK - size))  # the document that fills the block
                stop = min(full + 1, len(counts))
                held.append((docs[done:stop], counts[done:stop], ids[before : upto[stop - 1]]))
                size += int(upto[stop - 1]) - before
                done = stop
                if size >= BLOCK:
                    yield closed()
                    held, block, start, size = [], block + 1, start + size, 0
    if held:
        yield closed()


def write(docs: DataFrame, path: str, order: list[Column] | None = None, end_id: int = END_ID, vocabulary: str | None = None, parts: int | None = None) -> None:
    """Encode the texts and write their blocks to ``path`` ascending by the columns of ``order`` (``doc_id`` by default), nulls first."""
    order = order or [F.col("doc_id")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from blocks(batches, encoder(vocabulary), TaskContext.get().partitionId(), end_id)

    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *[c.alias(f"__hf_o{k}") for k, c in enumerate(order)])
    keys = [F.col(f"__hf_o{k}").asc_nulls_first() for k in range(len(order))]
    ranged = keyed.repartitionByRange(parts or part_count(docs.sparkSession), *keys).sortWithinPartitions(*keys, F.xxhash64("text"))
    map_batches(ranged.select("doc_id", "text"), run, BLOCK_SCHEMA).write.option("compression", "none").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(BLOCK_SCHEMA).parquet(path)


def decoded(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32), decoded from the files."""
    blocks = read(spark, path)
    totals = sorted((r["part"], r["n"]) for r in blocks.groupBy("part").agg(F.sum("n_ids").alias("n")).collect())  # a row for each written range
    offsets, before = [], 0
    for part, n in totals:
        offsets.append((part, before))
        before += n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, start, docs, counts, escapes, words in zip(*(batch.column(k).to_pylist() for k in range(6)), strict=True):
                ids = unpack(np.frombuffer(words, "<u8"), escapes).astype("<u4")
                ends = np.cumsum(counts)
                begins = ends - counts
                crc = [zlib.crc32(ids[a:b]) for a, b in zip(begins.tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([part] * len(docs), pa.int32()), pa.array(docs, pa.int64()), pa.array(begins + start, pa.int64()), pa.array(counts, pa.int64()), pa.array(crc, pa.int64())],
                    names=["part", "doc_id", "at", "n_tokens", "ids_crc32"],
                )

    rows = map_batches(blocks.select("part", "part_start", "doc_ids", "counts", "escapes", "words"), run, "part int, doc_id long, at long, n_tokens long, ids_crc32 long")
    table = spark.createDataFrame(offsets, "part int, before long")
    return rows.join(F.broadcast(table), "part").select("doc_id", (F.col("before") + F.col("at")).alias("start"), "n_tokens", "ids_crc32")


def encode_and_read(docs: DataFrame, order: list[Column] | None = None, **options) -> DataFrame:
    """Write ``docs`` to a new path in the shared folder and return what the files say of each document."""
    path = new_path(docs.sparkSession, "ids")
    write(docs, path, order, **options)
    return decoded(docs.sparkSession, path)
