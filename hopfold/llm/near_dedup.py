"""MinHash near-duplicate detection over word shingles.

One-permutation hashing with densification by per-bin probe permutations gives
each document one sketch from one hash per shingle; bands of the sketch are
bucket keys; in every bucket the smallest id is the hub, and only hub-member
pairs are candidates, so a bucket of m members gives m-1 pairs. Candidates are
confirmed on the full shingle sets. The members of buckets that then still hold
several components are joined once more, exactly, by their rarest shingles, so
no link between bucket members is lost and a passage that many documents share
makes no pairs by itself.
Documents with equal shingle sets are one row of the search. Texts move only
when a sieve of the candidates' ids lets them through, and then once for each
hub they meet; the members of a large hub are dealt to several tasks, each with
its own copy of the hub's text.

Defined results: a null or empty text has no shingles and links with nothing;
a null ``doc_id`` is its own row with a null component and is kept; rows that
share a ``doc_id`` are one node; extra columns are ignored; no rows give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import log

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopfold.llm.common import join_counted, map_batches, sieved, stage

SHINGLE = 5
ROWS = 4
BANDS = 20
#: Links are 100 * intersection >= PERCENT * union.
PERCENT = 85
#: Members of a hub that one task compares; more are dealt to several.
HUB_MEMBERS = 256
#: 64-bit words of the parity signature by which pairs of the exact join are told apart.
PARITY_WORDS = 16

_U = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit integer mixer, element-wise and wrapping."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class _WordHash(dict):
    """64-bit hash of a word, remembered for a bounded number of words."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= 100_000:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value


def shingle_hashes(text: str | None, cache: _WordHash, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles of a text."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    n = len(words)
    if not n:
        return np.empty(0, _U)
    w = np.fromiter(map(cache.__getitem__, words), _U, n)
    if n < size:
        acc = np.full(1, n, _U)
        for k in range(n):
            acc = _mix(acc * _U(0x9E3779B97F4A7C15) + w[k : k + 1])
        return acc
    m = n - size + 1
    acc = np.full(m, size, _U)
    for k in range(size):
        acc = acc * _U(0x9E3779B97F4A7C15) + w[k : k + m]
        acc ^= acc >> _U(29)
    return np.unique(_mix(acc))


class Sketcher:
    """Sketches of ``bands * rows`` bins, folded to one key per band."""

    def __init__(self, rows: int = ROWS, bands: int = BANDS, seed: int = 17):
        self.rows, self.bands, self.bins = rows, bands, rows * bands
        rng = np.random.default_rng(seed)
        self.probe = np.argsort(rng.random((self.bins, self.bins)), axis=1)
        self.probe_mark = _mix(np.arange(1, self.bins + 1, dtype=_U))

    def sketch(self, hashes: np.ndarray) -> np.ndarray:
        """Smallest hash per bin; an empty bin borrows from the first occupied bin of its own probe order."""
        at = ((hashes >> _U(32)) * _U(self.bins)) >> _U(32)  # rises with the sorted hash
        occupied, first = np.unique(at, return_index=True)
        values = np.zeros(self.bins, _U)
        full = np.zeros(self.bins, bool)
        occupied = occupied.astype(np.int64)
        values[occupied] = hashes[first]
        full[occupied] = True
        if not full.all():
            empty = np.flatnonzero(~full)
            order = self.probe[empty]
            lender = order[np.arange(len(empty)), full[order].argmax(axis=1)]
            values[empty] = values[lender]
        return values

    def keys(self, hashes: np.ndarray) -> np.ndarray:
        v = self.sketch(hashes).reshape(self.bands, self.rows)
        acc = _mix(np.arange(1, self.bands + 1, dtype=_U))
        for k in range(self.rows):
            acc = _mix(acc * _U(0x9E3779B97F4A7C15) + v[:, k])
        return acc


def _texts(docs: DataFrame) -> DataFrame:
    """(doc_id, text, t) with t the hash that tells the texts of one id apart."""
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("t"))


def sketches(docs: DataFrame, rows: int = ROWS, bands: int = BANDS, size: int = SHINGLE) -> DataFrame:
    """(doc_id, t, n_shingles, fp_a, fp_b, keys): text hash, set size, 128-bit set fingerprint, band keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, maker = _WordHash(), Sketcher(rows, bands)
        for batch in batches:
            n, a, b, keys = [], [], [], []
            for text in batch.column(1):
                h = shingle_hashes(text.as_py(), cache, size)
                n.append(len(h))
                if len(h):
                    a.append(np.add.reduce(_mix(h ^ _U(0xA5A5A5A5A5A5A5A5))).astype(np.int64))
                    b.append(np.add.reduce(_mix(h + _U(0x51_7C_C1_B7_27_22_0A_95))).astype(np.int64))
                    keys.append(maker.keys(h).astype(np.int64))
                else:
                    a.append(0), b.append(0), keys.append(None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(2), pa.array(n, pa.int64()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(keys, pa.list_(pa.int64()))],
                names=["doc_id", "t", "n_shingles", "fp_a", "fp_b", "keys"],
            )

    return map_batches(_texts(docs), run, "doc_id long, t long, n_shingles long, fp_a long, fp_b long, keys array<long>")


def _confirm(pairs: DataFrame, texts: DataFrame, size: int, percent: int) -> DataFrame:
    """Pairs of ids (a, b) whose full shingle sets pass the threshold; ``pairs`` name a text by id and hash (a, ta, b, tb)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, hub, known = _WordHash(), None, None
        for batch in batches:
            left, right = [], []
            for a, ta, deal, member, b, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (a, ta, deal) != hub:
                    hub, known = (a, ta, deal), None
                mine = shingle_hashes(text, cache, size)
                if not member:
                    known = mine
                    continue
                small, large = sorted((len(known), len(mine)))
                if 100 * small < percent * large:
                    continue
                common = len(np.intersect1d(known, mine, assume_unique=True))
                if 100 * common >= percent * (small + large - common):
                    left.append(a), right.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])

    hubs = pairs.groupBy("a", "ta").agg(F.ceil(F.count("*") / HUB_MEMBERS).cast("int").alias("deals"))
    members = pairs.join(hubs, ["a", "ta"]).select("a", "ta", F.pmod(F.xxhash64("b", "tb"), F.col("deals")).cast("int").alias("deal"), F.lit(1).alias("member"), F.col("b").alias("doc_id"), F.col("tb").alias("t"))
    heads = hubs.select("a", "ta", F.explode(F.sequence(F.lit(0), F.col("deals") - 1)).alias("deal"), F.lit(0).alias("member"), F.col("a").alias("doc_id"), F.col("ta").alias("t"))
    dealt = members.unionByName(heads).join(texts, ["doc_id", "t"]).repartition("a", "ta", "deal").sortWithinPartitions("a", "ta", "deal", "member")
    return map_batches(dealt.select("a", "ta", "deal", "member", F.col("doc_id").alias("b"), "text"), run, "a long, b long")


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component): smallest node reachable over the edges (a, b); isolated nodes are absent.

    Alternates the two star contractions (neighbours above a node, then below it,
    are hung on its smallest neighbour) until the edge set no longer changes.
    """

    def state(e: DataFrame) -> tuple:
        return tuple(e.agg(F.count("*"), F.expr("bit_xor(xxhash64(a, b))"), F.expr("sum(pmod(xxhash64(b, a), 1000003))")).first())

    edges = stage(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    before = state(edges)
    for _ in range(rounds):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b")))
        edges = stage(small.distinct(), "edges")
        after = state(edges)
        if after == before:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(
                edges.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
            )
        before = after
    raise RuntimeError("components did not settle")


def _open_sets(open_rows: DataFrame, texts: DataFrame, size: int) -> DataFrame:
    """(doc_id, t, component, n, hashes, parity): full sets, and the parity of their members in each of 64 * PARITY_WORDS places."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, bits = _WordHash(), 64 * PARITY_WORDS
        for batch in batches:
            sets = [shingle_hashes(t.as_py(), cache, size) for t in batch.column(3)]
            parity = [np.packbits(np.bincount((h & _U(bits - 1)).astype(np.int64), minlength=bits).astype(np.uint8) & 1).view(np.int64) for h in sets]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:3], pa.array([len(h) for h in sets], pa.int64()), pa.array([h.view(np.int64) for h in sets], pa.list_(pa.int64())), pa.array(parity, pa.list_(pa.int64()))],
                names=["doc_id", "t", "component", "n", "hashes", "parity"],
            )

    rows = texts.join(open_rows, ["doc_id", "t"]).select("doc_id", "t", "component", "text")
    return map_batches(rows, run, "doc_id long, t long, component long, n long, hashes array<long>, parity array<long>")


def _prefix_pairs(open_rows: DataFrame, texts: DataFrame, size: int, percent: int) -> DataFrame:
    """Pairs (a, ta, b, tb) of texts of different components that may pass the threshold; none that passes is left out.

    Two sets that pass share one of their rarest shingles: with all sets sorted by
    rarity, one among the first n - ceil(percent/100 n) + 1. A shingle of one
    document only makes no pair, so a document with enough of those is done. In
    the group of a shingle, the members outside its largest component meet the
    members of other components and of a size class that may pass. Three bounds
    are checked before a pair is made: sizes, what can still be shared from the
    shingle's places on, and the parity signatures, which differ in no more places
    than the sets do in members.
    """
    sets = stage(_open_sets(open_rows, texts, size), "sets")
    each = sets.select("doc_id", "t", "component", "n", F.explode("hashes").alias("h"))
    known = stage(each.groupBy("h").agg(F.count("*").alias("df"), F.min("component").alias("lo"), F.max("component").alias("hi")).where("df > 1"), "known")
    shared = join_counted(each, known, ["h"], "df")
    order = Window.partitionBy("doc_id", "t").orderBy("df", "h")
    whole = Window.partitionBy("doc_id", "t")
    length = F.col("n") - F.ceil(F.col("n") * percent / 100.0) + 1
    lone = F.col("n") - F.count("*").over(whole)
    first = shared.withColumns({"place": F.row_number().over(order), "lone": lone}).where((F.col("place") <= length - F.col("lone")) & (F.col("lo") < F.col("hi")))
    first = stage(first.select("h", "doc_id", "t", "component", "n", (F.col("place") + F.col("lone")).alias("p")), "prefixes")
    tally = first.groupBy("h", "component").agg(F.count("*").alias("m"))
    main = tally.groupBy("h").agg(F.max(F.struct("m", "component"))["component"].alias("main"), F.sum("m").alias("in_all"), F.count("*").alias("kinds")).where("kinds > 1").select("h", "main", "in_all")
    step = log(100 / percent) * 1.001  # sizes that may pass are of the same or the next class
    cut = join_counted(first, stage(main, "main"), ["h"], "in_all").join(sets.select("doc_id", "t", "parity"), ["doc_id", "t"])
    cut = stage(cut.withColumn("band", F.floor(F.log(F.col("n")) / step)), "cut")

    def side(tag: str, band) -> list:
        words = [F.get("parity", F.lit(k)).alias(f"{tag}w{k}") for k in range(PARITY_WORDS)]
        return [F.col("h").alias(f"{tag}h"), band.alias(f"{tag}s"), F.col("doc_id").alias(f"{tag}d"), F.col("t").alias(f"{tag}t"), F.col("component").alias(f"{tag}c"), F.col("n").alias(f"{tag}n"), F.col("p").alias(f"{tag}p"), *words]

    outside = cut.where("component <> main").select(*side("x", F.explode(F.sequence(F.col("band") - 1, F.col("band") + 1))))
    other = cut.select(*side("y", F.col("band")))
    both = F.col("xn") + F.col("yn")
    # at the first shingle that two sets share, in order of rarity, no more than what comes after it can be shared too
    most = 1 + F.least(F.col("xn") - F.col("xp"), F.col("yn") - F.col("yp"))
    apart = sum((F.bit_count(F.col(f"xw{k}").bitwiseXOR(F.col(f"yw{k}"))) for k in range(PARITY_WORDS)), F.lit(0))
    fits = (F.col("xc") != F.col("yc")) & (100 * F.least("xn", "yn") >= percent * F.greatest("xn", "yn")) & ((100 + percent) * most >= percent * both) & ((100 + percent) * apart <= (100 - percent) * both)
    found = outside.join(other, (F.col("xh") == F.col("yh")) & (F.col("xs") == F.col("ys")) & fits).select("xd", "xt", "yd", "yt")
    flip = F.struct("xd", "xt") > F.struct("yd", "yt")
    pick = lambda a, b: F.when(flip, F.col(b)).otherwise(F.col(a))
    return found.select(pick("xd", "yd").alias("a"), pick("xt", "yt").alias("ta"), pick("yd", "xd").alias("b"), pick("yt", "xt").alias("tb")).distinct()


def near_duplicates(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT, rows: int = ROWS, bands: int = BANDS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept), one row per input row."""
    sk = stage(sketches(docs, rows, bands, size), "sketches")
    live = sk.where("n_shingles > 0 and doc_id is not null")
    sets = live.groupBy("fp_a", "fp_b", "n_shingles").agg(F.min(F.struct("doc_id", "t")).alias("rep"), F.first("keys").alias("keys"))
    sets = stage(sets.select("fp_a", "fp_b", "n_shingles", F.col("rep.doc_id").alias("rep"), F.col("rep.t").alias("t"), "keys"), "sets")

    spread = sets.select(F.col("rep").alias("doc_id"), "t", F.explode("keys").alias("key"))
    buckets = spread.groupBy("key").agg(F.min(F.struct("doc_id", "t")).alias("hub"), F.count("*").alias("size")).where("size > 1")
    members = stage(spread.join(buckets, "key").select("key", "size", F.col("hub.doc_id").alias("hub"), F.col("hub.t").alias("hub_t"), "doc_id", "t"), "members")
    away = (F.col("doc_id") != F.col("hub")) | (F.col("t") != F.col("hub_t"))
    pairs = stage(members.where(away).select(F.col("hub").alias("a"), F.col("hub_t").alias("ta"), F.col("doc_id").alias("b"), F.col("t").alias("tb")).distinct(), "pairs")

    involved = stage(members.select("doc_id", "t").distinct(), "involved")
    texts = sieved(_texts(docs), involved, ["doc_id", "t"]).groupBy("doc_id", "t").agg(F.first("text").alias("text"))
    texts = stage(texts.join(involved, ["doc_id", "t"], "left_semi"), "texts")
    # sets that share an id are one node: their smallest ids are linked
    bounds = [f(c).alias(f"{c}_{k}") for c in ("fp_a", "fp_b") for k, f in (("lo", F.min), ("hi", F.max))]
    several = live.groupBy("doc_id").agg(*bounds).where("fp_a_lo < fp_a_hi or fp_b_lo < fp_b_hi").select("doc_id")
    own = live.join(several, "doc_id", "left_semi").join(sets.drop("t", "keys"), ["fp_a", "fp_b", "n_shingles"]).select("doc_id", "rep").distinct()
    same_id = own.join(own.groupBy("doc_id").agg(F.min("rep").alias("a")), "doc_id").select("a", F.col("rep").alias("b"))
    links = _confirm(pairs, texts, size, percent).unionByName(same_id)
    links = stage(links, "links")
    comps = components(links)

    placed = members.where("size > 2").join(comps.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("key", "doc_id", "t", F.coalesce("component", "doc_id").alias("component"))
    mixed = placed.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("key")
    open_rows = stage(placed.join(mixed, "key", "left_semi").select("doc_id", "t", "component").distinct(), "open")
    rest = _prefix_pairs(open_rows, texts, size, percent).join(pairs, ["a", "ta", "b", "tb"], "left_anti")
    rest = stage(rest, "rest")
    if not rest.isEmpty():
        more = stage(_confirm(rest, texts, size, percent), "more")
        if not more.isEmpty():
            comps = components(links.unionByName(more))
    comps = stage(comps, "components")

    named = sets.join(comps.withColumnRenamed("node", "rep"), "rep", "left").select("fp_a", "fp_b", F.col("n_shingles").alias("__n"), F.coalesce("component", "rep").alias("__c"))
    out = sk.drop("keys", "t").withColumnRenamed("n_shingles", "__m")
    joined = out.join(named, (out.fp_a == named.fp_a) & (out.fp_b == named.fp_b) & (out["__m"] == named["__n"]), "left")
    comp = F.when((F.col("__m") > 0) & F.col("doc_id").isNotNull(), F.col("__c")).otherwise(F.col("doc_id"))
    return joined.select("doc_id", F.col("__m").alias("n_shingles"), comp.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """The documents whose id is the smallest of its component, with the columns they came with."""
    gone = near_duplicates(docs, **options).where("not kept").select(F.col("doc_id").alias("__hf_id")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["__hf_id"], "left_anti")
