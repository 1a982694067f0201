"""Benchmark decontamination by a prefix-filtered set join.

Every benchmark item is cut into windows of ``window`` consecutive words (a
shorter item is one window). A window is a set of positioned shingles that must
be contained whole, so the prefix that any match has to share is a single
shingle: the one that is rarest over all documents. A first pass over the
documents counts the windows' shingles. A second one lists the places of the
prefix shingles, with the words around each. Both look at a sieve of shingle
hashes first, whose size is bounded however large the benchmark is; what passes
it meets the benchmark in a join by hash. There a place fixes where the window
would have to start (position bound) and must leave room for its length (length
bound), and the words are compared one by one with the window.

Shingles with a large share of all places are joined by broadcast, as long as
their windows are few; nothing else of the benchmark or of the documents is ever
in one process.

Defined results: a null or wordless text has no words and no hits; a null
``item_id`` or wordless item is no item; rows that share ``doc_id`` and text get
the same result; an empty benchmark hits nothing; ``drop_contaminated`` keeps
all columns.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopfold.llm.common import HOT_SHARE, bit_pages, in_sieve, map_batches, runs_of, stage
from hopfold.llm.near_dedup import _mix, _WordHash

WINDOW = 13
SHINGLE = 3
#: Bits of the sieve of shingle hashes: at least, and at most (64 MB).
LEAST_BITS, MOST_BITS = 1 << 22, 1 << 29
#: Windows of frequent shingles that may be broadcast (about 150 bytes each).
MOST_BROADCAST = 100_000

# Bytes of UTF-8 after A-Z became a-z; every byte of a non-ASCII character is 0x80 or more.
_WORD = re.compile(rb"[0-9a-z\x80-\xff]+")
_U = np.uint64


def words_of(text: str | None) -> list[bytes]:
    return _WORD.findall((text or "").encode("utf-8", "surrogatepass").lower())


def shingle_hashes(words: np.ndarray, size: int) -> np.ndarray:
    """Hash of the shingle of ``size`` words from each place of a run of word hashes."""
    n = max(0, len(words) - size + 1)
    acc = np.full(n, size, _U)
    for k in range(size):
        acc = acc * _U(0x9E3779B97F4A7C15) + words[k : k + n]
        acc ^= acc >> _U(29)
    return _mix(acc)


class Sieve:
    """Bits of a set of hashes, two for each; what is in the set always passes."""

    def __init__(self, pages: list[tuple[int, bytes]], bits: int):
        self.mask = _U(bits - 1)
        self.bytes = np.zeros(bits // 8, np.uint8)
        for page, held in pages:
            self.bytes[page * 4096 : page * 4096 + 4096] = np.frombuffer(held, np.uint8)

    def _at(self, place: np.ndarray) -> np.ndarray:
        return (self.bytes[(place >> _U(3)).astype(np.int64)] >> (place & _U(7)).astype(np.uint8)) & 1

    def passes(self, hashes: np.ndarray) -> np.ndarray:
        first = self._at(hashes & self.mask).astype(bool)
        first[first] = self._at((hashes[first] >> _U(32)) & self.mask).astype(bool)
        return first


def sieve_of(shingles: DataFrame, most_bits: int = MOST_BITS) -> Sieve:
    """The sieve of the column ``h``; only its bits come to the driver."""
    rows = shingles.select("h").distinct()
    bits = min(most_bits, max(min(LEAST_BITS, most_bits), 1 << (64 * rows.count()).bit_length()))
    low = F.col("h").bitwiseAND(F.lit(bits - 1))
    high = F.shiftrightunsigned("h", 32).bitwiseAND(F.lit(bits - 1))
    places = rows.select(F.explode(F.array(low, high)).alias("place"))
    return Sieve([(r["page"], bytes(r["bits"])) for r in bit_pages(places, F.col("place")).collect()], bits)  # a bounded number of pages


def item_windows(benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """(words, item): the windows of every item, each once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, out = [], []
            for item, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words = words_of(text)
                if item is None or not words:
                    continue
                for k in range(max(1, len(words) - window + 1)):
                    ids.append(item)
                    out.append(b" ".join(words[k : k + window]))
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary()), pa.array(ids, pa.string())], names=["words", "item"])

    rows = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text"))
    return map_batches(rows, run, "words binary, item string").distinct()


def window_shingles(windows: DataFrame, size: int = SHINGLE) -> DataFrame:
    """(words, n, size, k, h): the shingles of distinct windows; a window of fewer words is one shingle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = _WordHash()
        for batch in batches:
            rows: list[tuple] = []
            for joined in batch.column(0).to_pylist():
                words = joined.split(b" ")
                width = min(size, len(words))
                hashes = shingle_hashes(np.fromiter(map(cache.__getitem__, words), _U, len(words)), width)
                rows += [(joined, len(words), width, k, h) for k, h in enumerate(hashes.view(np.int64).tolist())]
            columns = list(zip(*rows, strict=True)) or [()] * 5
            kinds = (pa.binary(), pa.int32(), pa.int32(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["words", "n", "size", "k", "h"])

    return map_batches(windows.select("words").distinct(), run, "words binary, n int, size int, k int, h long")


class _Reader:
    """Words of a batch of texts, their places, and the hashes that pass a sieve."""

    def __init__(self, sieve: Sieve, sizes: list[int]):
        self.sieve, self.sizes, self.cache = sieve, sizes, _WordHash()

    def read(self, texts: pa.Array) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray]:
        """(words of all texts, where each text ends among them, places that pass, their hashes)."""
        words: list[bytes] = []
        ends = np.zeros(len(texts) + 1, np.int64)
        for k, text in enumerate(texts):
            words += words_of(text.as_py())
            ends[k + 1] = len(words)
        hashed = np.fromiter(map(self.cache.__getitem__, words), _U, len(words))
        of = np.repeat(np.arange(len(texts)), np.diff(ends))
        at, found = [], []
        for size in self.sizes:
            h = shingle_hashes(hashed, size)
            ok = self.sieve.passes(h)
            if size > 1:
                ok &= of[: len(h)] == of[size - 1 :][: len(h)]  # not across texts
            at.append(np.flatnonzero(ok))
            found.append(h[ok])
        none = np.empty(0, np.int64)
        return words, ends, np.concatenate([none, *at]), np.concatenate([none.view(_U), *found])


def shingle_counts(docs: DataFrame, sieve: Sieve, sizes: list[int]) -> DataFrame:
    """(h, places): occurrences over all documents of the hashes that pass."""
    sent = docs.sparkSession.sparkContext.broadcast(sieve)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = _Reader(sent.value, sizes)
        for batch in batches:
            h, n = np.unique(np.concatenate([np.empty(0, _U), *[reader.read(x.column(0))[3] for x in runs_of(batch, 0)]]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n)], names=["h", "n"])

    return map_batches(docs.select(F.col("text").cast("string")), run, "h long, n long").groupBy("h").agg(F.sum("n").alias("places"))


def prefixes(shingles: DataFrame, counts: DataFrame) -> DataFrame:
    """(h, k, n, size, words, places): the rarest shingle of every window; one that no document has makes no join row."""
    known = shingles.join(counts, "h", "left").withColumn("places", F.coalesce("places", F.lit(0).cast("long")))
    best = known.groupBy("words").agg(F.min(F.struct("places", "h", "k", "n", "size")).alias("b"))
    return best.select("b.h", "b.k", "b.n", "b.size", "words", "b.places").where("places > 0")


def places(docs: DataFrame, sieve: Sieve, sizes: list[int], window: int = WINDOW) -> DataFrame:
    """(doc_id, d, t, n_words, found) of every row: ``found`` are the places that pass, with the words around them.

    d and t name a text: its id (0 for null) and a hash of the text and of whether the id is null.
    """
    sent = docs.sparkSession.sparkContext.broadcast(sieve)
    kind = pa.list_(pa.struct([("h", pa.int64()), ("at", pa.int64()), ("lead", pa.int32()), ("around", pa.binary())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = _Reader(sent.value, sizes)
        for batch in (x for whole in batches for x in runs_of(whole, 3)):
            words, ends, at, hashes = reader.read(batch.column(3))
            found: list[list] = [[] for _ in range(batch.num_rows)]
            rows = np.searchsorted(ends, at, "right") - 1
            for row, p, h in zip(rows.tolist(), at.tolist(), hashes.view(np.int64).tolist(), strict=True):
                lo, hi = max(int(ends[row]), p - window + 1), min(int(ends[row + 1]), p + window)
                found[row].append({"h": h, "at": p - int(ends[row]), "lead": p - lo, "around": b" ".join(words[lo:hi])})
            columns = [*batch.columns[:3], pa.array(np.diff(ends)), pa.array(found, kind)]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "d", "t", "n_words", "found"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *_named(docs), F.col("text").cast("string").alias("text"))
    return map_batches(rows, run, "doc_id long, d long, t long, n_words long, found array<struct<h:long,at:long,lead:int,around:binary>>")


def _named(docs: DataFrame) -> list:
    return [F.coalesce(F.col("doc_id").cast("long"), F.lit(0)).cast("long").alias("d"), F.xxhash64(F.col("text").cast("string"), F.col("doc_id").isNull()).alias("t")]


def _verified(read: DataFrame, prefix: DataFrame) -> DataFrame:
    """(d, t, lo, hi, words): windows that stand in a text, each place once."""
    cand = read.where(F.size("found") > 0).select("d", "t", F.explode("found").alias("f")).select("d", "t", "f.*").distinct()
    total = prefix.select("h", "places").distinct().agg(F.sum("places")).first()[0] or 0
    often = F.col("places") > total * HOT_SHARE  # fewer shingles than 1 / HOT_SHARE
    windows = prefix.drop("places", "size")
    if 0 < prefix.where(often).count() <= MOST_BROADCAST:
        many = prefix.where(often)
        cold = cand.join(F.broadcast(many.select("h").distinct()), "h", "left_anti").join(prefix.where(~often).drop("places", "size"), "h")
        joined = cand.join(F.broadcast(many.drop("places", "size")), "h").unionByName(cold)
    else:
        joined = cand.join(windows, "h")
    here = F.slice(F.split(F.col("around").cast("string"), " "), F.col("lead") - F.col("k") + 1, F.col("n"))
    fits = (F.col("lead") >= F.col("k")) & (F.col("at") >= F.col("k"))
    same = F.when(fits, F.array_join(here, " ") == F.col("words").cast("string")).otherwise(False)
    lo = F.col("at") - F.col("k")
    return joined.where(same).select("d", "t", lo.alias("lo"), (lo + F.col("n")).alias("hi"), "words").distinct()


def found_windows(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, shingle: int = SHINGLE, most_bits: int = MOST_BITS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(texts, hits, items): (doc_id, d, t, n_words) of every row, (d, t, lo, hi, words) of every place of a window, and (words, item)."""
    items = stage(item_windows(benchmark, window), "windows")
    shingles = stage(window_shingles(items, shingle), "shingles")
    sizes = sorted(r["size"] for r in shingles.select("size").distinct().collect())  # up to ``shingle`` rows
    if sizes:
        counts = shingle_counts(docs, sieve_of(shingles, most_bits), sizes)
        prefix = stage(prefixes(shingles, counts), "prefixes")
        sizes = sorted(r["size"] for r in prefix.select("size").distinct().collect())
    else:
        prefix = shingles.select("h", "k", "n", "size", "words", F.lit(0).cast("long").alias("places"))
    read = stage(places(docs, sieve_of(prefix, most_bits), sizes, window), "places")
    return read.drop("found"), stage(_verified(read, prefix), "hits"), items


def hit_spans(hits: DataFrame) -> DataFrame:
    """(d, t, lo, hi): the places of words that stand in a window, as ranges that do not touch."""
    order = Window.partitionBy("d", "t").orderBy("lo", "hi")
    before = F.max("hi").over(order.rowsBetween(Window.unboundedPreceding, -1))
    begun = hits.select("d", "t", "lo", "hi").distinct().withColumn("new", (before.isNull() | (F.col("lo") > before)).cast("int"))
    runs = begun.withColumn("run", F.sum("new").over(order))
    return runs.groupBy("d", "t", "run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).drop("run")


def judged(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """(doc_id, d, t, n_words, n_hit, items, contaminated) of every row; ``items`` are sorted as strings."""
    texts, hits, items = found_windows(docs, benchmark, **options)
    hit = hit_spans(hits).groupBy("d", "t").agg(F.sum(F.col("hi") - F.col("lo")).alias("n_hit"))
    whose = hits.select("d", "t", "words").distinct().join(items, "words").groupBy("d", "t").agg(F.array_sort(F.collect_set("item")).alias("items"))
    found = hit.join(whose, ["d", "t"])
    out = texts.join(found, ["d", "t"], "left").withColumns({"n_hit": F.coalesce("n_hit", F.lit(0).cast("long")), "items": F.coalesce("items", F.array().cast("array<string>"))})
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def contamination(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """(doc_id, n_words, n_hit, n_items, items_sha256, contaminated), one row per document row."""
    got = judged(docs, benchmark, **options)
    return got.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        "contaminated",
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents that are not contaminated, with the columns they came with.

    Rows that a sieve of the contaminated ones lets through are compared with
    them in a join; all others stay where they are.
    """
    bad = stage(judged(docs, benchmark, **options).where("contaminated").select(F.col("d").alias("__hf_d"), F.col("t").alias("__hf_t")).distinct(), "contaminated")
    d, t = _named(docs)
    marked = in_sieve(docs.withColumns({"__hf_d": d, "__hf_t": t}), bad, ["__hf_d", "__hf_t"])
    clean = marked.where("not __hf_maybe").unionByName(marked.where("__hf_maybe").join(bad, ["__hf_d", "__hf_t"], "left_anti"))
    return clean.select(*[F.col(f"`{c}`") for c in docs.columns])


def items_digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
