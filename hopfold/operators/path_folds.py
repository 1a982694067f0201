"""Folds of paths over one vertex from their edges: ends are folded at their middle before they meet the links.

A record (root, mid, end) of a link adds what its middle's ends add, the root's
own left out. So each middle folds its ends once, a link takes that fold with
its own root out, and a root folds its links: work and tables grow with the
edges, however many records there are. Every record has its share in the result,
and none is listed.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopfold.functions import vector as V
from hopfold.operators.folds import Fold
from hopfold.operators.hierarchy import DependencyHierarchy
from hopfold.staging import stage

#: Middles whose folds are broadcast at a time (about 250 bytes each at four dimensions).
FOLDS_AT_ONCE = 500_000
#: So many broadcasts for one type at most; beyond, links and folds of middles are dealt by their middle.
MOST_BLOCKS = 16
#: Vertices whose vectors may be broadcast to the ends.
BROADCAST_VECTORS = 4_000_000

#: Exponents of softmax that are taken below the greatest end; those of middles whose next end is further away are taken below that.
FAR = 600.0

_KEYS = ["type_rank", "mid"]


def folds_at_middles(h: DependencyHierarchy, deep: Fold, middle: Fold) -> bool:
    """Whether a record's vector is a sum of its leaves' and the root is an end of all its middles (or none is left out)."""
    p = h.paths
    return p is not None and deep.kind in ("sum", "mean") and middle.kind in ("sum", "mean", "max", "min", "softmax") and (p.mirrored or not p.simple)


def _tasks(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))


def _vectors(features: DataFrame, key: str, c: str, d: int) -> DataFrame:
    return features.select(F.col("vid").alias(key), *[x.alias(f"{c}{i}") for i, x in enumerate(V.items(F.col("x"), d))])


def _at_middles(ends: DataFrame, features: DataFrame, kind: str, simple: bool, k: float, d: int) -> DataFrame:
    """(type_rank, mid, n, ...): the fold of the ends of every middle, and what is needed to take one of them out again.

    Sums are s. Extremes are a, how often it comes is c, and the next one is b. For
    softmax s and v are sums of exponentials below a of all but the greatest ends:
    no link has to subtract what outweighs the rest.
    """
    vectors, n = _vectors(features, "end", "e", d), _tasks(ends)
    dealt = ends.repartition(n, *_KEYS).join(F.broadcast(vectors) if features.count() <= BROADCAST_VECTORS else vectors, "end")
    e, a, dims = [F.col(f"e{i}") for i in range(d)], [F.col(f"a{i}") for i in range(d)], range(d)
    if kind in ("sum", "mean"):
        return dealt.groupBy(*_KEYS).agg(F.count("*").alias("n"), *[F.sum(e[i]).alias(f"s{i}") for i in dims])
    best = F.min if kind == "min" else F.max
    out = dealt.groupBy(*_KEYS).agg(F.count("*").alias("n"), *[best(e[i]).alias(f"a{i}") for i in dims])
    if kind != "softmax" and not simple:
        return out
    rows = dealt.join(out.hint("shuffle_hash"), _KEYS)
    cols = [F.count_if(e[i] == a[i]).alias(f"c{i}") for i in dims] + [best(F.when(e[i] != a[i], e[i])).alias(f"b{i}") for i in dims]
    if kind == "softmax":
        rows = rows.select("*", *[F.when(e[i] != a[i], F.exp((e[i] - a[i]) / k)).otherwise(F.lit(0.0)).alias(f"x{i}") for i in dims])
        cols += [F.sum(f"x{i}").alias(f"s{i}") for i in dims] + [F.sum((e[i] - a[i]) * F.col(f"x{i}")).alias(f"v{i}") for i in dims]
    return rows.groupBy(*_KEYS).agg(*cols).join(out.hint("shuffle_hash"), _KEYS)


def _far(k: float, i: int) -> Column:
    """Whether the exponentials of all but the greatest end may be too small for a double."""
    return F.col(f"a{i}") - F.col(f"b{i}") > FAR * k


def _with_next(folded: DataFrame, ends: DataFrame, features: DataFrame, k: float, d: int) -> DataFrame:
    """Softmax folds of middles with p and q: sums of exponentials below b where b is far from a, of all but the greatest ends."""
    dims = range(d)
    far = folded.where(reduce(Column.__or__, [F.coalesce(_far(k, i), F.lit(False)) for i in dims]))
    if far.isEmpty():
        return folded
    below = [F.when(F.col(f"e{i}") != F.col(f"a{i}"), F.col(f"e{i}") - F.col(f"b{i}")) for i in dims]
    sums = [F.sum(F.exp(g / k)).alias(f"p{i}") for i, g in enumerate(below)] + [F.sum(g * F.exp(g / k)).alias(f"q{i}") for i, g in enumerate(below)]
    rows = ends.join(far.select(*_KEYS, *[f"{c}{i}" for c in "ab" for i in dims]), _KEYS).join(_vectors(features, "end", "e", d), "end")
    return stage(folded.join(rows.groupBy(*_KEYS).agg(*sums), _KEYS, "left"), "middles")


def _in_range(folded: DataFrame, k: float, d: int) -> DataFrame | None:
    """Softmax folds of middles with s and v below one value x for all of them, if every end of every middle is in a double's range there."""
    dims = range(d)
    high = [((F.col(f"m{i}") + F.col(f"a{i}")) / k) for i in dims]
    low = [((F.col(f"m{i}") + F.coalesce(F.col(f"b{i}"), F.col(f"a{i}"))) / k) for i in dims]
    ends = folded.agg(*[F.max(c).alias(f"h{i}") for i, c in enumerate(high)], *[F.min(c).alias(f"l{i}") for i, c in enumerate(low)]).first()
    if any(ends[f"h{i}"] is None or not ends[f"h{i}"] - ends[f"l{i}"] <= FAR for i in dims):
        return None
    rows = folded.select("*", *[c.alias(f"t{i}") for i, c in enumerate(high)], *[F.exp(c - ends[f"h{i}"]).alias(f"x{i}") for i, c in enumerate(high)])
    cols = [x for i in dims for x in (f"a{i}", f"c{i}", f"t{i}", f"x{i}", (F.col(f"s{i}") * F.col(f"x{i}")).alias(f"s{i}"), (F.col(f"v{i}") * F.col(f"x{i}")).alias(f"v{i}"))]
    return rows.select(*_KEYS, "n", *cols)


def _of_links(rows: DataFrame, kind: str, simple: bool, k: float, d: int) -> DataFrame:
    """(root, type_rank, ...) of every link with records: their sums y and number n, their extremes y, or for softmax t, and s and y times exp(t) as sums of their weights and of what they weigh ("near": t is the same for all links of a root)."""
    out, dims = int(simple), range(d)
    rows = rows.where(F.col("n") > out).withColumn("n", F.col("n") - out)
    r, m, a = [[F.col(f"{c}{i}") for i in dims] for c in "rma"]
    if kind in ("sum", "mean"):
        sums = [F.col("n") * (r[i] + m[i]) + F.col(f"s{i}") - (r[i] if simple else F.lit(0.0)) for i in dims]
        return rows.select("root", "type_rank", "n", *[(s / k).alias(f"y{i}") for i, s in enumerate(sums)])
    alone = [(r[i] == a[i]) & (F.col(f"c{i}") == 1) if simple else F.lit(False) for i in dims]
    if kind in ("max", "min"):
        return rows.select("root", "type_rank", *[((r[i] + m[i] + (F.when(alone[i], F.col(f"b{i}")).otherwise(a[i]) if simple else a[i])) / k).alias(f"y{i}") for i in dims])
    if simple:
        rows = rows.select("*", *[F.exp((r[i] - a[i]) / k).alias(f"o{i}") for i in dims])
    if kind == "near":
        whole = [F.col(f"s{i}") + F.col(f"c{i}") * F.col(f"x{i}") for i in dims]
        own = [F.col(f"o{i}") * F.col(f"x{i}") if simple else F.lit(0.0) for i in dims]
        rows = rows.select(
            "root", "type_rank", *[(r[i] / k + F.col(f"t{i}")).alias(f"t{i}") for i in dims],
            *[(F.when(alone[i], F.col(f"s{i}")).otherwise(whole[i] - own[i]) if simple else whole[i]).alias(f"s{i}") for i in dims],
            *[(F.col(f"v{i}") - (r[i] - a[i]) * own[i] if simple else F.col(f"v{i}")).alias(f"v{i}") for i in dims],
        )
        return rows.select("root", "type_rank", *[f"s{i}" for i in dims], *[(F.col(f"s{i}") * F.col(f"t{i}") + F.col(f"v{i}") / k).alias(f"y{i}") for i in dims])
    tops, cols, nexts = [], [], "p0" in rows.columns
    for i in dims:
        s, v, top = F.col(f"s{i}") + F.col(f"c{i}"), F.col(f"v{i}"), a[i]
        if simple:
            s, v = F.when(alone[i], F.col(f"s{i}")).otherwise(s - F.col(f"o{i}")), v - (r[i] - a[i]) * F.col(f"o{i}")
        if nexts:
            far = alone[i] & F.coalesce(_far(k, i), F.lit(False))
            s, v, top = F.when(far, F.col(f"p{i}")).otherwise(s), F.when(far, F.col(f"q{i}")).otherwise(v), F.when(far, F.col(f"b{i}")).otherwise(top)
        tops.append(((r[i] + m[i] + top) / k).alias(f"t{i}"))
        cols += [s.alias(f"s{i}"), v.alias(f"v{i}")]
    rows = rows.select("root", "type_rank", *tops, *cols)
    return rows.select("root", "type_rank", *[f"t{i}" for i in dims], *[f"s{i}" for i in dims], *[(F.col(f"s{i}") * F.col(f"t{i}") + F.col(f"v{i}") / k).alias(f"y{i}") for i in dims])


def _merged(rows: DataFrame, kind: str, d: int) -> DataFrame:
    """The same columns as ``rows`` once for every root and type."""
    keys, dims = ["root", "type_rank"], range(d)
    if kind in ("sum", "mean"):
        return rows.groupBy(*keys).agg(F.sum("n").alias("n"), *[F.sum(f"y{i}").alias(f"y{i}") for i in dims])
    if kind == "near":
        return rows.groupBy(*keys).agg(*[F.sum(f"{c}{i}").alias(f"{c}{i}") for c in "sy" for i in dims])
    if kind != "softmax":
        return rows.groupBy(*keys).agg(*[(F.max if kind == "max" else F.min)(f"y{i}").alias(f"y{i}") for i in dims])
    tops = rows.groupBy(*keys).agg(*[F.max(f"t{i}").alias(f"__t{i}") for i in dims]).withColumnRenamed("type_rank", "__type")
    # the difference keeps the type out of the join's keys: rows that are dealt by root are not sent again
    near = rows.join(tops.hint("shuffle_hash"), "root").where(F.col("type_rank") - F.col("__type") == 0)
    near = near.select("*", *[F.exp(F.col(f"t{i}") - F.col(f"__t{i}")).alias(f"x{i}") for i in dims])
    return near.groupBy(*keys).agg(*[F.max(f"__t{i}").alias(f"t{i}") for i in dims], *[F.sum(F.col(f"{c}{i}") * F.col(f"x{i}")).alias(f"{c}{i}") for c in "sy" for i in dims])


def _blocks(middles: DataFrame) -> list[Column] | None:
    """Conditions on (type_rank, mid) that part the middles into sets small enough to broadcast; none if a type has too many."""
    sizes = {r["type_rank"]: r["n"] for r in middles.groupBy("type_rank").agg(F.count("*").alias("n")).collect()}  # a row a type
    if sum(sizes.values()) <= FOLDS_AT_ONCE:
        return [F.lit(True)]
    out = []
    for t, n in sorted(sizes.items()):
        blocks = -(-n // FOLDS_AT_ONCE)
        if blocks > MOST_BLOCKS:
            return None
        of = F.pmod(F.xxhash64("mid", F.lit(11)), F.lit(blocks))
        out += [(F.col("type_rank") == t) & (of == b) if blocks > 1 else F.col("type_rank") == t for b in range(blocks)]
    return out


def merged_types(h: DependencyHierarchy, features: DataFrame, deep: Fold, middle: Fold, d: int) -> DataFrame:
    """(root, type_rank, x) of the two lowest gaps of a hierarchy for which ``folds_at_middles`` holds.

    Links are dealt by root and get the folds of their middles by broadcasts of a
    bounded size, so no vector is sent for a link.
    """
    kind, simple, k = middle.kind, h.paths.simple, 3.0 if deep.kind == "mean" else 1.0
    features, n = stage(features, "features"), _tasks(features)
    folded = _at_middles(h.paths.ends, features, kind, simple, k, d).join(_vectors(features, "mid", "m", d), "mid")
    folded = stage(folded, "middles")
    if kind == "softmax":
        near = _in_range(folded, k, d)
        kind = "softmax" if near is None else "near"
        folded = near if near is not None else _with_next(folded, h.paths.ends, features, k, d) if simple else folded
    roots, parts = _vectors(features, "root", "r", d).hint("shuffle_hash"), []
    blocks = _blocks(folded)
    for block in blocks or [None]:
        links = h.paths.links if block is None else h.paths.links.where(block)
        if block is None:
            rows = links.join(folded, _KEYS).join(roots, "root")
        else:
            rows = links.repartition(n, "root").join(roots, "root").join(F.broadcast(folded.where(block)), _KEYS)
        parts.append(stage(_merged(_of_links(rows, kind, simple, k, d), kind, d), "types"))
    out = reduce(DataFrame.unionByName, parts)
    out = _merged(out, kind, d) if len(parts) > 1 else out
    per = {"mean": ["n"] * d, "softmax": [f"s{i}" for i in range(d)], "near": [f"s{i}" for i in range(d)]}.get(kind)
    return out.select("root", "type_rank", F.array(*[F.col(f"y{i}") / F.col(per[i]) if per else F.col(f"y{i}") for i in range(d)]).alias("x"))
