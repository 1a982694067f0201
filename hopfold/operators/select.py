"""Neighbour selection: what the first stage of a layer may mean by a neighbour."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hopfold.functions.rng import draw, unit
from hopfold.graph import TYPES, PropertyGraph, etype
from hopfold.operators.hierarchy import DependencyHierarchy, Paths, SchemaTree, running_sums
from hopfold.staging import stage

#: The six patterns over customers (0), parts (1) and suppliers (2): two for each kind of root.
SHOP_PATTERNS = ((0, 1, 0), (0, 2, 0), (1, 0, 1), (1, 2, 1), (2, 0, 2), (2, 1, 2))


def _one_leaf(pairs: DataFrame, *extra: str) -> DataFrame:
    return pairs.select("root", F.lit(0).alias("type_rank"), F.array("leaf").alias("leaves"), *extra)


def select_direct(g: PropertyGraph, direction: str = "in") -> DependencyHierarchy:
    """Adjacent vertices: a view of the edges, nothing is built."""
    into = g.edges.select(F.col("dst").alias("root"), F.col("src").alias("leaf"), "weight")
    out = g.edges.select(F.col("src").alias("root"), F.col("dst").alias("leaf"), "weight")
    pairs = {"in": into, "out": out}.get(direction)
    return DependencyHierarchy(_one_leaf(into.unionByName(out) if pairs is None else pairs, "weight"), flat=True, leaves_per_record=1)


def select_direct_by_type(g: PropertyGraph) -> DependencyHierarchy:
    """Adjacent vertices, one neighbour type for each vertex type."""
    pairs = g.edges.select(F.col("dst").alias("root"), F.pmod(F.floor(F.col("etype") / TYPES), F.lit(TYPES)).cast("int").alias("type_rank"), F.array("src").alias("leaves"))
    return DependencyHierarchy(pairs, SchemaTree(tuple((t,) for t in range(3))), leaves_per_record=1)


def adjacency(g: PropertyGraph) -> DataFrame:
    """(vid, nbrs): out-neighbours ascending, each once."""
    return g.edges.select(F.col("src").alias("vid"), "dst").distinct().groupBy("vid").agg(F.sort_array(F.collect_list("dst")).alias("nbrs"))


def numbered_edges(g: PropertyGraph) -> tuple[DataFrame, DataFrame]:
    """((at, dst), (vid, first, n)): distinct edges numbered by source and destination, and each source's run of numbers.

    A hub's edges are spread over tasks like all others: numbers come from ranges of (src, dst).
    """
    edges = g.edges.select(F.struct("src", "dst").alias("e")).distinct().withColumn("one", F.lit(1))
    rows = stage(running_sums(edges, "e", "one").select(F.col("__before").cast("long").alias("at"), F.col("e.src").alias("src"), F.col("e.dst").alias("dst")), "numbered")
    spans = rows.groupBy(F.col("src").alias("vid")).agg(F.min("at").alias("first"), F.count("*").alias("n"))
    return rows.select("at", "dst"), stage(spans, "spans")


def walk_traces(g: PropertyGraph, walks: int = 10, hops: int = 3, seed: int = 42, epoch: int = 0) -> DataFrame:
    """(root, walk, step, vid): steps of all walks, step 0 at the root; a walk ends where nothing leads on."""
    wide = _walk_rows(g, walks, hops, seed, epoch)
    steps = F.array(*[F.struct(F.lit(k).cast("long").alias("step"), F.col(f"v{k}").alias("vid")) for k in range(hops + 1)])
    return wide.select("root", "walk", F.explode(steps).alias("s")).select("root", "walk", "s.step", "s.vid").where("vid is not null")


def _walk_rows(g: PropertyGraph, walks: int, hops: int, seed: int, epoch: int) -> DataFrame:
    """(root, walk, v0, v1, ...): a step looks up the run of its vertex, draws a number in it, and joins the edge of that number."""
    edges, spans = numbered_edges(g)
    rows = g.vertices.select(F.col("vid").alias("root"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(walks - 1).cast("long"))).alias("walk")).withColumn("v0", F.col("root"))
    for k in range(1, hops + 1):
        pick = F.col("first") + F.pmod(draw(F.col("root"), F.col("walk"), k, epoch, seed), F.col("n"))
        rows = rows.join(spans.withColumnRenamed("vid", f"v{k - 1}"), f"v{k - 1}", "left").withColumn("at", pick).drop("first", "n")
        rows = rows.join(edges.withColumnRenamed("dst", f"v{k}"), "at", "left").drop("at")
    return rows


def select_walks(g: PropertyGraph, walks: int = 10, hops: int = 3, top_k: int = 10, seed: int = 42, epoch: int = 0) -> DependencyHierarchy:
    """The ``top_k`` vertices that random walks from a root visit most, ties by smaller id; weight is the visits."""
    rows = _walk_rows(g, walks, hops, seed, epoch)
    seen = rows.select("root", F.explode(F.array(*[F.col(f"v{k}") for k in range(1, hops + 1)])).alias("leaf")).where("leaf is not null and leaf <> root")
    visits = seen.groupBy("root", "leaf").agg(F.count("*").alias("visits"))
    best = Window.partitionBy("root").orderBy(F.col("visits").desc(), "leaf")
    top = visits.withColumn("place", F.row_number().over(best)).where(F.col("place") <= top_k)
    return DependencyHierarchy(_one_leaf(top.withColumn("weight", F.col("visits").cast("double")), "weight"), flat=True, leaves_per_record=1)


def select_weighted_walks(g: PropertyGraph, walks: int, hops: int, top_k: int, seed: int = 42) -> DependencyHierarchy:
    """As ``select_walks`` with steps chosen by edge weight: the draw falls in a running share of the weights.

    A source's weights lie end to end, and their length is cut in as many cells
    as it has edges. A step joins the cell of its draw with the edges that reach
    into it: two an edge on average, and a hub's cells are spread over tasks.
    """
    edges = g.edges.where("weight > 0").groupBy("src", "dst").agg(F.sum("weight").alias("weight")).select(F.struct("src", "dst").alias("e"), "weight")
    rows = stage(running_sums(edges, "e", "weight").select("e.src", "e.dst", "weight", F.col("__before").alias("lo")), "shares")
    spans = stage(rows.groupBy("src").agg(F.min("lo").alias("first"), F.sum("weight").alias("all"), F.count("*").alias("n")), "spans")
    cell = lambda at: F.least(F.floor(at * F.col("n") / F.col("all")), F.col("n") - 1)
    near = rows.join(spans, "src").withColumns({"lo": F.col("lo") - F.col("first"), "hi": F.col("lo") - F.col("first") + F.col("weight")})
    near = stage(near.select("src", "dst", "lo", "hi", F.explode(F.sequence(cell(F.col("lo")), cell(F.col("hi")))).alias("cell")), "cells")
    rows = g.vertices.select(F.col("vid").alias("root"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(walks - 1).cast("long"))).alias("walk")).withColumn("v0", F.col("root"))
    for k in range(1, hops + 1):
        spot = unit(F.col("root"), F.col("walk"), k, 0, seed) * F.col("all")
        here = rows.withColumnRenamed(f"v{k - 1}", "src").join(spans.select("src", "all", "n"), "src", "left").withColumn("spot", spot)
        here = here.withColumn("cell", cell(F.col("spot"))).drop("all", "n")
        step = near.select(F.col("src").alias("__s"), F.col("cell").alias("__c"), "lo", "hi", F.col("dst").alias(f"v{k}"))
        found = here.join(step, (F.col("src") == F.col("__s")) & (F.col("cell") == F.col("__c")) & (F.col("lo") < F.col("spot")) & (F.col("spot") <= F.col("hi")), "left")
        rows = found.drop("__s", "__c", "lo", "hi", "spot", "cell").withColumnRenamed("src", f"v{k - 1}")
    seen = rows.select("root", F.explode(F.array(*[F.col(f"v{k}") for k in range(1, hops + 1)])).alias("leaf")).where("leaf is not null and leaf <> root")
    visits = seen.groupBy("root", "leaf").agg(F.count("*").cast("double").alias("weight"))
    best = Window.partitionBy("root").orderBy(F.col("weight").desc(), "leaf")
    return DependencyHierarchy(_one_leaf(visits.withColumn("place", F.row_number().over(best)).where(F.col("place") <= top_k), "weight"), flat=True, leaves_per_record=1)


def _typed(g: PropertyGraph, a: int, b: int) -> DataFrame:
    return g.edges.where(F.col("etype") == etype(a, b)).select("src", "dst")


def metapath_pairs(g: PropertyGraph, pattern: tuple[int, ...], simple: bool = True) -> DataFrame:
    """(v0, v1, ...): paths whose vertex types follow the pattern; types are filtered before the joins."""
    paths = _typed(g, pattern[0], pattern[1]).select(F.col("src").alias("v0"), F.col("dst").alias("v1"))
    for k in range(2, len(pattern)):
        step = _typed(g, pattern[k - 1], pattern[k]).select(F.col("src").alias(f"v{k - 1}"), F.col("dst").alias(f"v{k}"))
        paths = paths.join(step, f"v{k - 1}")
        if simple:
            for j in range(k - 1):
                paths = paths.where(F.col(f"v{k}") != F.col(f"v{j}"))
    return paths.select(*[f"v{k}" for k in range(len(pattern))])


def metapath_paths(g: PropertyGraph, patterns: tuple[tuple[int, ...], ...], simple: bool = True) -> Paths:
    """All patterns of three vertices at once: each side takes one pass over the edges."""

    def side(step: int, src: str, dst: str) -> DataFrame:
        ranks: dict[int, list[int]] = {}
        for rank, p in enumerate(patterns):
            ranks.setdefault(etype(p[step], p[step + 1]), []).append(rank)
        once = all(len(found) == 1 for found in ranks.values())
        of = F.lit(None).cast("int" if once else "array<int>")
        for kind, found in ranks.items():
            of = F.when(F.col("etype") == kind, F.lit(found[0]) if once else F.array(*map(F.lit, found))).otherwise(of)
        return g.edges.where(F.col("etype").isin(list(ranks))).select(F.col("src").alias(src), F.col("dst").alias(dst), (of if once else F.explode(of)).alias("type_rank"))

    return Paths(side(0, "root", "mid"), side(1, "mid", "end"), simple, mirrored=g.both_ways and len(set(patterns)) == len(patterns) and all(p == p[::-1] and p[0] != p[1] for p in patterns))


def select_metapaths(g: PropertyGraph, patterns: tuple[tuple[int, ...], ...] = SHOP_PATTERNS, simple: bool = True, max_per_root: int | None = None, seed: int = 42) -> DependencyHierarchy:
    """All instances of all patterns; the root is a leaf of its own instances."""
    width = len(patterns[0]) if len({len(p) for p in patterns}) == 1 else None
    if width == 3 and g.distinct_edges and not max_per_root:
        paths = metapath_paths(g, patterns, simple)
        return DependencyHierarchy(paths.meet().select("root", "type_rank", F.array("root", "mid", "end").alias("leaves")), SchemaTree(tuple(patterns)), leaves_per_record=3, paths=paths)
    out: DataFrame | None = None
    for rank, p in enumerate(patterns):
        part = metapath_pairs(g, p, simple).select(F.col("v0").alias("root"), F.lit(rank).alias("type_rank"), F.array(*[F.col(f"v{k}") for k in range(len(p))]).alias("leaves"))
        out = part if out is None else out.unionByName(part)
    if max_per_root:
        w = Window.partitionBy("root", "type_rank").orderBy(draw(F.array_join(F.transform("leaves", lambda v: v.cast("string")), "|"), seed), "leaves")
        out = out.withColumn("place", F.row_number().over(w)).where(F.col("place") <= max_per_root).drop("place")
    return DependencyHierarchy(out, SchemaTree(tuple(patterns)), leaves_per_record=width)


def select_metapaths_late_filter(g: PropertyGraph, pattern: tuple[int, int, int]) -> DataFrame:
    """The same paths of one pattern with types looked at only after all paths of that length are made (a baseline)."""
    t = g.vertices.select("vid", "vtype")
    e = g.edges.select("src", "dst")
    paths = e.select(F.col("src").alias("v0"), F.col("dst").alias("v1")).join(e.select(F.col("src").alias("v1"), F.col("dst").alias("v2")), "v1").where("v0 <> v2")
    for k, kind in enumerate(pattern):
        paths = paths.join(t.select(F.col("vid").alias(f"v{k}"), F.col("vtype").alias(f"t{k}")), f"v{k}").where(F.col(f"t{k}") == kind)
    return paths.select("v0", "v1", "v2")


def anchor_sets(g: PropertyGraph, k: int, size: int, seed: int = 42) -> DataFrame:
    """(set_no, leaf): k sets of ``size`` vertices drawn by hash."""
    drawn: DataFrame | None = None
    for s in range(k):
        part = g.vertices.select(F.lit(s).cast("long").alias("set_no"), F.col("vid").alias("leaf"), draw(F.col("vid"), s, seed).alias("h")).orderBy("h", "leaf").limit(size)
        drawn = part if drawn is None else drawn.unionByName(part)
    return drawn.select("set_no", "leaf")


def select_anchor_sets(g: PropertyGraph, k: int = 3, size: int = 5, seed: int = 42) -> DependencyHierarchy:
    """Every root has the same k sets as neighbours; k * size rows are stored and joined on demand."""
    drawn = stage(anchor_sets(g, k, size, seed), "sets")
    sets = drawn.groupBy("set_no").agg(F.sort_array(F.collect_list("leaf")).alias("leaves"))
    rows = g.vertices.select(F.col("vid").alias("root")).crossJoin(F.broadcast(sets))  # k rows on one side
    return DependencyHierarchy(rows.select("root", F.lit(0).alias("type_rank"), "leaves"), SchemaTree(((0,),)), leaves_per_record=size, shared=drawn)


def ring_pairs(g: PropertyGraph, k: int) -> DataFrame:
    """(root, dist, leaf): vertices at shortest-path length 1..k, by a frontier that leaves out what was reached."""
    e = g.edges.select(F.col("src").alias("leaf"), F.col("dst").alias("next")).distinct()
    reached = g.vertices.select(F.col("vid").alias("root"), F.lit(0).alias("dist"), F.col("vid").alias("leaf"))
    frontier = reached
    for step in range(1, k + 1):
        found = frontier.join(e, "leaf").select("root", F.col("next").alias("leaf")).distinct()
        frontier = stage(found.join(reached.select("root", "leaf"), ["root", "leaf"], "left_anti").select("root", F.lit(step).alias("dist"), "leaf"), "frontier")
        if frontier.isEmpty():
            break
        reached = reached.unionByName(frontier)
    return reached.where("dist > 0")


def select_rings(g: PropertyGraph, k: int = 3) -> DependencyHierarchy:
    """Ring i of a root is its neighbour of type i - 1, one record for each vertex of the ring."""
    rows = ring_pairs(g, k).select("root", (F.col("dist") - 1).cast("int").alias("type_rank"), F.array("leaf").alias("leaves"))
    return DependencyHierarchy(rows, SchemaTree(tuple((i,) for i in range(k))), leaves_per_record=1)


def select_sampled(g: PropertyGraph, fanout: int, seed: int = 42, epoch: int = 0) -> DependencyHierarchy:
    """At most ``fanout`` in-neighbours of each root, by hash order (a sampling operator)."""
    w = Window.partitionBy("root").orderBy(draw(F.col("root"), F.col("leaf"), epoch, seed), "leaf")
    pairs = g.edges.select(F.col("dst").alias("root"), F.col("src").alias("leaf"), "weight").withColumn("place", F.row_number().over(w)).where(F.col("place") <= fanout)
    return DependencyHierarchy(_one_leaf(pairs, "weight"), flat=True, leaves_per_record=1)


def select_custom(g: PropertyGraph, by_type: list[Callable[[PropertyGraph], DataFrame]]) -> DependencyHierarchy:
    """One function for each neighbour type, from the graph to (root, leaves)."""
    out: DataFrame | None = None
    for rank, fn in enumerate(by_type):
        part = fn(g).select("root", F.lit(rank).alias("type_rank"), "leaves")
        out = part if out is None else out.unionByName(part)
    return DependencyHierarchy(out, SchemaTree(tuple((r,) for r in range(len(by_type)))))


def select_by_vertex(g: PropertyGraph, by_type: list[Callable[[Column, Column], Column]]) -> DependencyHierarchy:
    """One function for each neighbour type, asked for every vertex: from its id and its neighbours to lists of leaves.

    The neighbours are an array of (vid, etype, weight) of the in-edges, ascending;
    the answer is an array of arrays of ids, each a record. A function that looks at
    one vertex needs its neighbours in one row, hubs included; ``select_custom``
    has no such need.
    """
    near = g.edges.groupBy(F.col("dst").alias("root")).agg(F.sort_array(F.collect_set(F.struct(F.col("src").alias("vid"), "etype", "weight"))).alias("nbrs"))
    out: DataFrame | None = None
    for rank, fn in enumerate(by_type):
        part = near.select("root", F.lit(rank).alias("type_rank"), F.explode(fn(F.col("root"), F.col("nbrs"))).alias("leaves")).where(F.size("leaves") > 0)
        out = part if out is None else out.unionByName(part)
    return DependencyHierarchy(out, SchemaTree(tuple((r,) for r in range(len(by_type)))))
