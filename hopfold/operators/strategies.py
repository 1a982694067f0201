"""Executing the folds of a hierarchy: three strategies with equal results.

``scatter_only`` writes the gathered vectors of every gap before it reduces
them, for a bounded number of records at a time. ``scatter_fused`` joins and reduces the deepest gap in one stage, so its
messages are never stored. ``hybrid`` also folds the schema tree inside the row:
all types of a root meet in one aggregate as slots, and the levels above them
fold slots to slots without an exchange.

A nested hierarchy takes one fold a gap: leaves to instances, instances to
types, then one for every level of the schema tree up to the root. A single
fold above the types serves all levels there.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopfold.functions import vector as V
from hopfold.operators.folds import MAX, MEAN, SUM, Fold, fold_groups
from hopfold.operators.hierarchy import DependencyHierarchy
from hopfold.operators.path_folds import folds_at_middles, merged_types
from hopfold.staging import kept_for_now, stage

STRATEGIES = ("scatter_only", "scatter_fused", "hybrid")


def messages(h: DependencyHierarchy, features: DataFrame) -> DataFrame:
    """(root, type_rank, leaves, pos, leaf, x[, weight]): the vector of every leaf of every record."""
    rows = h.records.select("*", F.posexplode("leaves").alias("pos", "leaf"))
    return rows.join(features.select(F.col("vid").alias("leaf"), "x"), "leaf")


def fold_hierarchy(h: DependencyHierarchy, features: DataFrame, folds: tuple[Fold, ...], d: int, strategy: str = "hybrid") -> DataFrame:
    """(vid, x) for every root that has records; ``folds`` go from the deepest gap to the root."""
    if strategy not in STRATEGIES:
        raise ValueError(strategy)
    gaps = 1 if h.flat else 3 + len(h.tree.levels)
    if len(folds) not in ({1} if h.flat else {3, gaps}):
        raise ValueError(f"a {'flat' if h.flat else 'nested'} hierarchy of this tree takes {gaps} folds")
    if h.flat:
        rows = messages(h, features).withColumnRenamed("root", "vid")
        if strategy == "scatter_only":
            rows = stage(rows.select("vid", "leaf", "x", *(["weight"] if "weight" in rows.columns else [])), "messages")
        return fold_groups(rows, ["vid"], folds[0], d)
    deep, middle, tops = folds[0], folds[1], folds[2:]
    tops = tops * (gaps - 2) if len(tops) == 1 else tops
    if any(f.kind == "concat" for f in tops[:-1]):
        raise ValueError("slots are concatenated at the root only")
    if strategy == "hybrid":
        return _hybrid(h, features, deep, middle, tops, d)
    if streams(h, deep, middle):
        made = stored_types if strategy == "scatter_only" else streamed_types
        types = stage(made(h, features, deep, middle, d), "types")
        if h.tree.single and tops[-1].kind != "concat":
            return types.select(F.col("root").alias("vid"), "x")
        return _scatter_up(types, h, tops, d, lambda rows, name: stage(rows, name))
    rows = messages(h, features).select("root", "type_rank", "leaves", "pos", "leaf", "x")
    if strategy == "scatter_only":
        rows = stage(rows, "messages")
    instances = stage(fold_groups(rows, ["root", "type_rank", "leaves"], deep, d, "pos"), "instances")
    types = stage(fold_groups(instances, ["root", "type_rank"], middle, d), "types")
    if h.tree.single and tops[-1].kind != "concat":
        return types.select(F.col("root").alias("vid"), "x")  # one type: the tree is its root, there is no gap to fold
    return _scatter_up(types, h, tops, d, lambda rows, name: stage(rows, name))


def _parents(level: tuple[tuple[int, ...], ...]) -> list[int]:
    """The group of each member."""
    of = {t: k for k, group in enumerate(level) for t in group}
    return [of[t] for t in range(len(of))]


def _scatter_up(types: DataFrame, h: DependencyHierarchy, tops: tuple[Fold, ...], d: int, written=lambda rows, name: rows) -> DataFrame:
    """(vid, x) from (root, type_rank, x): an exchange for every level of the schema tree."""
    rows, slots = types.withColumnRenamed("type_rank", "slot"), h.tree.types
    for level, fold in zip(h.tree.levels, tops, strict=False):
        up = F.get(F.array(*map(F.lit, _parents(level))), F.col("slot"))
        rows, slots = written(fold_groups(rows.withColumn("slot", up), ["root", "slot"], fold, d), "groups"), len(level)
    rows = rows.withColumnRenamed("root", "vid")
    if tops[-1].kind != "concat":
        return fold_groups(rows, ["vid"], tops[-1], d)
    x = V.items(F.col("x"), d)
    wide = rows.groupBy("vid").agg(*[F.max(F.when(F.col("slot") == t, x[i])).alias(f"s{t}_{i}") for t in range(slots) for i in range(d)])
    return wide.select("vid", F.array(*[F.coalesce(f"s{t}_{i}", F.lit(0.0)) for t in range(slots) for i in range(d)]).alias("x"))


def instance_vectors(h: DependencyHierarchy, features: DataFrame, deep: Fold, d: int) -> DataFrame:
    """(root, type_rank, leaves, x) of every record. Records of one length join features place by place and fold in the row."""
    k = h.leaves_per_record
    if not k or deep.kind not in ("sum", "mean", "max", "min"):
        return fold_groups(messages(h, features), ["root", "type_rank", "leaves"], deep, d, "pos")
    rows = h.records.select("root", "type_rank", "leaves", *[F.get("leaves", F.lit(p)).alias(f"l{p}") for p in range(k)])
    for p in range(k):
        rows = rows.join(features.select(F.col("vid").alias(f"l{p}"), F.col("x").alias(f"x{p}")), f"l{p}")
    # one expression a dimension: the whole gap stays in generated code, and no array is made that is taken apart again
    places = [V.items(F.col(f"x{p}"), d) for p in range(k)]
    if deep.kind in ("max", "min"):
        pick = F.greatest if deep.kind == "max" else F.least
        cols = [pick(*[x[i] for x in places]) if k > 1 else places[0][i] for i in range(d)]
    else:
        sums = [sum((x[i] for x in places[1:]), places[0][i]) for i in range(d)]
        cols = [c / float(k) for c in sums] if deep.kind == "mean" else sums
    return rows.select("root", "type_rank", "leaves", F.array(*cols).alias("x"))


_ROW_FOLDS = ("sum", "mean", "max", "min")
#: Records whose vectors ``stored_types`` writes at a time.
MESSAGES_AT_ONCE = 32_000_000


def streams(h: DependencyHierarchy, deep: Fold, middle: Fold) -> bool:
    """Whether records may pass from the join that makes them into the folds, without being sent or stored."""
    return h.paths is not None and deep.kind in _ROW_FOLDS and middle.kind in (*_ROW_FOLDS, "softmax")


def _in_row(kind: str, a: Column, b: Column) -> Column:
    return {"max": F.greatest, "min": F.least}[kind](a, b) if kind in ("max", "min") else a + b


def _path_sides(h: DependencyHierarchy, features: DataFrame, deep: Fold, d: int) -> tuple[DataFrame, DataFrame, list[Column]]:
    """Links and ends with the vectors of their leaves, and the vector of a record in a row where both meet.

    Vectors join edges, of which there are few, and not records; the root's and
    the middle's are folded there, unless the kind of the fold is "apart".
    """

    def joined(rows: DataFrame, key: str, c: str) -> DataFrame:
        return rows.join(features.select(F.col("vid").alias(key), *[x.alias(f"{c}{i}") for i, x in enumerate(V.items(F.col("x"), d))]), key)

    links = joined(joined(h.paths.links, "root", "r"), "mid", "m")
    if deep.kind == "apart":
        return links, joined(h.paths.ends, "end", "e"), []
    links = links.select("root", "type_rank", "mid", *[_in_row(deep.kind, F.col(f"r{i}"), F.col(f"m{i}")).alias(f"a{i}") for i in range(d)])
    ends = joined(h.paths.ends, "end", "e")
    cols = [_in_row(deep.kind, F.col(f"a{i}"), F.col(f"e{i}")) for i in range(d)]
    return links, ends, [c / 3.0 for c in cols] if deep.kind == "mean" else cols


def streamed_types(h: DependencyHierarchy, features: DataFrame, deep: Fold, middle: Fold, d: int) -> DataFrame:
    """(root, type_rank, x): ends are folded at their middles where records are sums, else every record is folded as it leaves the join of links and ends; only partial folds are sent.

    For softmax the greatest values go back to the links before the second pass, so that no record meets them in a join.
    """
    if folds_at_middles(h, deep, middle):
        return merged_types(h, features, deep, middle, d)
    links, ends, cols = _path_sides(h, features, deep, d)
    keys = ["root", "type_rank"]
    if middle.kind == "softmax":
        links, ends = stage(links, "links"), stage(ends, "ends")  # both are read twice
    rows = h.paths.meet(links, ends).select(*keys, F.array(*cols).alias("x"))
    if middle.kind != "softmax":
        return fold_groups(rows, keys, middle, d)
    tops = fold_groups(rows, keys, MAX, d).select(*keys, *[x.alias(f"t{i}") for i, x in enumerate(V.items(F.col("x"), d))])
    rows = h.paths.meet(links.join(tops, keys), ends)
    e = [F.exp(c - F.col(f"t{i}")) for i, c in enumerate(cols)]
    sums = rows.groupBy(*keys).agg(*[(F.sum(c * e[i]) / F.sum(e[i])).alias(f"y{i}") for i, c in enumerate(cols)])
    return sums.select(*keys, F.array(*[F.col(f"y{i}") for i in range(d)]).alias("x"))


def path_blocks(h: DependencyHierarchy, links: DataFrame, at_once: int | None = None) -> Iterator[DataFrame]:
    """The links of disjoint sets of roots, which together are all: so many sets that one makes about ``at_once`` records."""
    lead = h.paths.links.groupBy("type_rank", "mid").agg(F.count("*").alias("k"))
    meet = h.paths.ends.groupBy("type_rank", "mid").agg(F.count("*").alias("n")).join(lead, ["type_rank", "mid"])
    records = meet.agg(F.sum(F.col("k") * F.col("n"))).first()[0] or 0
    blocks = -(-int(records) // (at_once or MESSAGES_AT_ONCE)) or 1
    for b in range(blocks):
        yield links if blocks == 1 else links.where(F.pmod(F.xxhash64("root", F.lit(7)), F.lit(blocks)) == b)


def stored_types(h: DependencyHierarchy, features: DataFrame, deep: Fold, middle: Fold, d: int, named: bool = False) -> DataFrame:
    """(root, type_rank, x): all gathered vectors of a block of roots are written, then their records, then their types; then the next block.

    ``named`` writes the middle and end of every record with it, as a vertex of its own.
    """
    links, ends, _ = _path_sides(h, features, Fold("apart"), d)
    keys, out = ["root", "type_rank"], None
    name = ["mid", "end"] if named else []
    with kept_for_now(links, "links") as links, kept_for_now(ends, "ends") as ends:
        for block in path_blocks(h, links):
            with kept_for_now(h.paths.meet(block, ends).drop(*([] if named else ["mid", "end"])), "messages") as sent:
                x = [_in_row(deep.kind, _in_row(deep.kind, F.col(f"r{i}"), F.col(f"m{i}")), F.col(f"e{i}")) for i in range(d)]
                with kept_for_now(sent.select(*keys, *name, F.array(*[c / 3.0 if deep.kind == "mean" else c for c in x]).alias("x")), "instances") as instances:
                    part = stage(fold_groups(instances, keys, middle, d), "types")
            out = part if out is None else out.unionByName(part)
    return out


_DENSE = ("sum", "mean", "max", "min", "concat")


def _fold_slots(slots: list[list[Column]], kind: str, d: int) -> list[Column]:
    """One slot from several; a slot without a vector is null in all its places."""
    if kind in ("max", "min"):
        pick = F.greatest if kind == "max" else F.least
        return [pick(*[x[i] for x in slots]) if len(slots) > 1 else slots[0][i] for i in range(d)]
    total = [sum((F.coalesce(x[i], F.lit(0.0)) for x in slots), F.lit(0.0)) for i in range(d)]
    present = sum((x[0].isNotNull().cast("int") for x in slots), F.lit(0))
    return [F.when(present > 0, t / present if kind == "mean" else t) for t in total]


def _hybrid(h: DependencyHierarchy, features: DataFrame, deep: Fold, middle: Fold, tops: tuple[Fold, ...], d: int) -> DataFrame:
    streamed = streams(h, deep, middle)
    rows = None if streamed else instance_vectors(h, features, deep, d).drop("leaves")
    types, x = h.tree.types, V.items(F.col("x"), d)
    names = [[f"s{t}_{i}" for i in range(d)] for t in range(types)]
    dense = all(f.kind in _DENSE for f in tops)
    if dense and not streamed and middle.kind in ("sum", "mean", "max", "min"):
        # conditional folds of all types in one aggregate: one exchange for both gaps below and above the types
        how = {"sum": F.sum, "mean": F.avg, "max": F.max, "min": F.min}[middle.kind]
        wide = rows.groupBy("root").agg(*[how(F.when(F.col("type_rank") == t, x[i])).alias(names[t][i]) for t in range(types) for i in range(d)])
    else:
        inner = streamed_types(h, features, deep, middle, d) if streamed else fold_groups(rows, ["root", "type_rank"], middle, d)
        if not dense:
            return _scatter_up(inner, h, tops, d)
        wide = inner.groupBy("root").agg(*[F.max(F.when(F.col("type_rank") == t, x[i])).alias(names[t][i]) for t in range(types) for i in range(d)])
    slots = [[F.col(n) for n in ns] for ns in names]
    for k, (level, fold) in enumerate(zip(h.tree.levels, tops, strict=False)):
        made = [_fold_slots([slots[t] for t in group], fold.kind, d) for group in level]
        wide = wide.select("root", *[c.alias(f"g{k}_{j}_{i}") for j, cs in enumerate(made) for i, c in enumerate(cs)])
        slots = [[F.col(f"g{k}_{j}_{i}") for i in range(d)] for j in range(len(level))]
    out = [F.coalesce(c, F.lit(0.0)) for cs in slots for c in cs] if tops[-1].kind == "concat" else _fold_slots(slots, tops[-1].kind, d)
    return wide.select(F.col("root").alias("vid"), F.array(*out).alias("x"))


def fold_by_type(h: DependencyHierarchy, features: DataFrame, kinds: dict[int, str], d: int) -> DataFrame:
    """One fold for each neighbour type, all in one aggregate; slots are added over types."""
    rows = instance_vectors(h, features, MEAN, d)
    x = V.items(F.col("x"), d)
    how = {"sum": F.sum, "mean": F.avg, "max": F.max, "min": F.min}
    wide = rows.groupBy("root").agg(*[how[k](F.when(F.col("type_rank") == t, x[i])).alias(f"s{t}_{i}") for t, k in kinds.items() for i in range(d)])
    cols = [sum((F.coalesce(F.col(f"s{t}_{i}"), F.lit(0.0)) for t in list(kinds)[1:]), F.coalesce(F.col(f"s{list(kinds)[0]}_{i}"), F.lit(0.0))) for i in range(d)]
    return wide.select(F.col("root").alias("vid"), F.array(*cols).alias("x"))


def scatter_reduce(rows: DataFrame, values: str, index: str, how: str = "sum") -> DataFrame:
    """(slot, val): values of an array reduced by an equally long array of slots."""
    pairs = rows.select(F.explode(F.arrays_zip(F.col(values).alias("v"), F.col(index).alias("i"))).alias("p"))
    return pairs.groupBy(F.col("p.i").cast("long").alias("slot")).agg(getattr(F, how)("p.v").alias("val"))


def fold_factorised(g, patterns, features: DataFrame, d: int, middle: str = "mean", top: str = "mean") -> DataFrame:
    """The metapath fold with mean leaves and linear upper folds, without making any instance.

    For a-b-a patterns with simple paths: summed over paths r-m-e, the leaves give
    n x_r + sum over m of (deg(m) - 1) x_m + sum over m of (all x_e at m - x_r), where n is the number of paths.
    """
    from hopfold.operators.select import _typed

    out: DataFrame | None = None
    x = V.items(F.col("x"), d)
    for rank, p in enumerate(patterns):
        if len(p) != 3 or p[0] != p[2]:
            raise ValueError("patterns of the form a-b-a only")
        ends = _typed(g, p[1], p[2]).select(F.col("src").alias("m"), F.col("dst").alias("e")).join(features.withColumnRenamed("vid", "e"), "e")
        at_mid = ends.groupBy("m").agg(F.count("*").alias("deg"), *[F.sum(x[i]).alias(f"e{i}") for i in range(d)])
        mids = at_mid.join(features.select(F.col("vid").alias("m"), F.col("x").alias("xm")), "m")
        links = _typed(g, p[0], p[1]).select(F.col("src").alias("root"), F.col("dst").alias("m")).join(mids, "m")
        sums = links.groupBy("root").agg(F.sum(F.col("deg") - 1).alias("n"), F.count("*").alias("k"), *[F.sum((F.col("deg") - 1) * F.get("xm", F.lit(i)) + F.col(f"e{i}")).alias(f"t{i}") for i in range(d)])
        part = sums.where("n > 0").join(features.withColumnRenamed("vid", "root"), "root")
        leaves = [(F.col("n") * F.get("x", F.lit(i)) + F.col(f"t{i}") - F.col("k") * F.get("x", F.lit(i))) / 3.0 for i in range(d)]
        vec = [c / F.col("n") if middle == "mean" else c for c in leaves]
        part = part.select(F.col("root").alias("vid"), F.lit(rank).alias("type_rank"), F.array(*vec).alias("x"))
        out = part if out is None else out.unionByName(part)
    return fold_groups(out, ["vid"], MEAN if top == "mean" else SUM, d)
