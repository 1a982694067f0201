"""The dependency hierarchy of a layer: records, schema tree, level subgraphs, packed layouts and their sizes."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopfold.graph import PropertyGraph
from hopfold.staging import stage


@dataclass(frozen=True)
class SchemaTree:
    """Neighbour types as leaves of a small tree: type ranks 0..n-1, optionally gathered in groups below the root, and
    those in groups of groups (``above``, level after level)."""

    patterns: tuple[tuple[int, ...], ...] = ()
    groups: tuple[tuple[int, ...], ...] = ()
    above: tuple[tuple[tuple[int, ...], ...], ...] = ()

    @property
    def types(self) -> int:
        return max(1, len(self.patterns))

    @property
    def single(self) -> bool:
        """One type: the tree is its root alone."""
        return len(self.patterns) <= 1 and not self.groups

    @property
    def nodes(self) -> int:
        return 1 if self.single else 1 + self.types + sum(map(len, self.levels))

    @property
    def levels(self) -> tuple[tuple[tuple[int, ...], ...], ...]:
        """Groups of each level between the types and the root, lowest first."""
        return ((self.groups,) if self.groups else ()) + self.above

    def __post_init__(self):
        below = self.types
        for level in self.levels:
            if sorted(t for g in level for t in g) != list(range(below)):
                raise ValueError("groups must hold every type or group below them once")
            below = len(level)

    def table(self, spark) -> DataFrame:
        rows = [(0, -1, 0, -1, [])] + [(1 + t, 0, 1, t, list(p)) for t, p in enumerate(self.patterns)]
        return spark.createDataFrame(rows, "node_id int, parent int, level int, type_rank int, pattern array<int>")


#: Middles whose sizes may be broadcast; more are joined by a shuffle.
BROADCAST_MIDDLES = 1_000_000


@dataclass(frozen=True)
class Paths:
    """Records (root, mid, end) as what they are joined from: links (root, type_rank, mid) and ends (type_rank, mid, end).

    No link and no end comes twice. There are as many of both as edges, however
    many records they make. In simple paths the end is not the root.
    """

    links: DataFrame
    ends: DataFrame
    simple: bool = True
    #: Links with n, once they were counted and kept.
    sized: DataFrame | None = None
    #: The roots of every middle are its ends, which are of another type than it, and no link is of two types.
    mirrored: bool = False
    #: (root, type_rank, n, links), once records and links were counted and kept.
    totals: DataFrame | None = None
    #: (type_rank, mid, n): ends of every middle, kept with ``totals``.
    sizes: DataFrame | None = None

    def kept(self) -> Paths:
        """The same paths with their links counted once for all who ask."""
        return replace(self, sized=stage(self.counted()[0].select("root", "type_rank", "mid", "n"), "links"))

    def tallied(self) -> Paths:
        """The same paths with the records of every root and type counted once; links are not kept."""
        sized = replace(self, sizes=stage(self._sizes(), "sizes"))
        per = sized.counted()[0].groupBy("root", "type_rank").agg(F.sum("n").alias("n"), F.count("*").alias("links"))
        return replace(sized, totals=stage(per, "totals"))

    def _sizes(self) -> DataFrame:
        return self.ends.groupBy("type_rank", "mid").agg(F.count("*").alias("n"))

    def meet(self, links: DataFrame | None = None, ends: DataFrame | None = None) -> DataFrame:
        """A row for each record; more columns of either side come along.

        The sides are far smaller than what they make, so the number of tasks is given: it must not follow from their size.
        """
        links, ends, keys = self.links if links is None else links, self.ends if ends is None else ends, ["type_rank", "mid"]
        n = int(links.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))
        rows = links.repartition(n, *keys).join(ends.repartition(n, *keys).hint("merge"), keys)
        return rows.where("root <> end") if self.simple else rows

    def counted(self, places: bool = False) -> tuple[DataFrame, DataFrame]:
        """Links with n, their records, and (if they were not kept and are not mirrored) __own, not null if the root is one of the ends of their middle. With ``places`` ends have their place there, and __own is the root's.

        Nothing but edges is read: a link makes a record of every end but its own root.
        """
        if self.sized is not None and not places:
            return self.sized, self.ends
        keys = ["type_rank", "mid"]
        ends = self.ends.withColumn("place", F.lit(0).cast("long") if not places else (F.row_number().over(Window.partitionBy(*keys).orderBy("end")) - 1).cast("long"))
        sizes = self._sizes() if self.sizes is None else self.sizes
        if self.sizes is not None and sizes.count() <= BROADCAST_MIDDLES:
            sizes = F.broadcast(sizes)
        if self.mirrored and not places:  # a root is always one of the ends
            return self.links.join(sizes, keys).withColumn("n", F.col("n") - int(self.simple)).where("n > 0"), ends
        own = ends.select(*keys, F.col("end").alias("root"), F.col("place").alias("__own"))
        links = self.links.join(sizes, keys).join(own, [*keys, "root"], "left")
        less = F.col("__own").isNotNull().cast("long") if self.simple else F.lit(0)
        return links.withColumn("n", F.col("n") - less).where("n > 0"), ends

    def numbered(self) -> DataFrame:
        """(root, type_rank, leaves, inst_no) as of ``DependencyHierarchy.numbered``: what came before a record's link, and its end's place. No record is sorted."""
        links, ends = self.counted(places=True)
        w = Window.partitionBy("root", "type_rank").orderBy("mid").rowsBetween(Window.unboundedPreceding, -1)
        links = links.withColumn("first", F.coalesce(F.sum("n").over(w), F.lit(0)))
        over = F.coalesce((F.col("place") > F.col("__own")).cast("long"), F.lit(0)) if self.simple else F.lit(0)
        return self.meet(links, ends).select("root", "type_rank", F.array("root", "mid", "end").alias("leaves"), (F.col("first") + F.col("place") - over).cast("long").alias("inst_no"))


@dataclass
class DependencyHierarchy:
    """Records (root, type_rank, leaves[, weight]) under one schema tree; ``flat`` ones have one leaf a record and one type."""

    records: DataFrame
    tree: SchemaTree = field(default_factory=SchemaTree)
    flat: bool = False
    leaves_per_record: int | None = None
    #: (set_no, leaf) where all roots have the same sets of leaves.
    shared: DataFrame | None = None
    #: The same records before they are made, where they are paths over one vertex.
    paths: Paths | None = None

    def numbered(self) -> DataFrame:
        """Records with inst_no, counted from 0 in each root and type by leaves."""
        if self.paths is not None:
            return self.paths.numbered()
        w = Window.partitionBy("root", "type_rank").orderBy("leaves")
        return self.records.withColumn("inst_no", (F.row_number().over(w) - 1).cast("long"))

    def record_counts(self) -> DataFrame:
        """(root, type_rank, n, leaves): records of every root and type, and leaves of them all."""
        if self.paths is not None:
            if self.paths.totals is not None:
                return self.paths.totals.select("root", "type_rank", "n", (F.col("n") * 3).alias("leaves"))
            return self.paths.counted()[0].groupBy("root", "type_rank").agg(F.sum("n").alias("n"), (F.sum("n") * 3).alias("leaves"))
        return self.records.groupBy("root", "type_rank").agg(F.count("*").alias("n"), F.sum(F.size("leaves")).alias("leaves"))

    def level_sizes(self) -> DataFrame:
        """(gap, links, dsts) of ``level`` 3, 2 and 1 of a nested hierarchy, from counts by root and type; no link is named for it."""
        c = stage(self.record_counts(), "counts")
        deep = c.agg(F.sum("leaves").alias("links"), F.sum("n").alias("dsts")).select(F.lit(3).cast("long").alias("gap"), "links", "dsts")
        middle = c.agg(F.sum("n").alias("links"), F.count("*").alias("dsts")).select(F.lit(2).cast("long").alias("gap"), "links", "dsts")
        top = c.agg(F.count("*").alias("links"), F.count_distinct("root").alias("dsts")).select(F.lit(1).cast("long").alias("gap"), "links", "dsts")
        return deep.unionByName(middle).unionByName(top)

    def level(self, gap: int) -> DataFrame:
        """(dst, src) between level ``gap`` and the one above: 3 leaves -> instances, 2 instances -> types, 1 types -> root.

        Instances and type nodes are named by text keys built from root, type and number.
        """
        root, kind, inst = F.col("root").cast("string"), F.col("type_rank").cast("string"), F.col("inst_no").cast("string")
        rows = self.numbered()
        if self.flat:
            return rows.select(root.alias("dst"), F.explode(F.transform("leaves", lambda v: v.cast("string"))).alias("src"))
        if gap == 3:
            return rows.select(F.concat_ws("/", root, kind, inst).alias("dst"), F.explode(F.col("leaves").cast("array<string>")).alias("src"))
        if gap == 2:
            return rows.select(F.concat_ws("/", root, kind).alias("dst"), F.concat_ws("/", root, kind, inst).alias("src"))
        return rows.select("root", "type_rank").distinct().select(root.alias("dst"), F.concat_ws("/", root, kind).alias("src"))

    def roots(self) -> DataFrame:
        return self.records.select("root").distinct()


def build_hierarchy(records: DataFrame, tree: SchemaTree, flat: bool = False, width: int | None = None, paths: Paths | None = None) -> DependencyHierarchy:
    """Checks the records against the tree: type ranks inside it, leaves present. ``paths`` make the same records, which have the types of their links."""
    outside = (F.col("type_rank") < 0) | (F.col("type_rank") >= tree.types)
    wrong = paths.links.where(outside) if paths is not None else records.where(outside | (F.size("leaves") < 1))
    if not wrong.isEmpty():
        raise ValueError("records with a type outside the schema tree or without leaves")
    return DependencyHierarchy(records, tree, flat, width, paths=paths)


def running_sums(rows: DataFrame, key: str, *values: str) -> DataFrame:
    """``rows`` (distinct keys) with __before, the sum of ``value`` over all smaller keys, by ranges with counted offsets: no task sorts everything.

    Several values are summed in one go, as __before_<value>.
    """
    n = max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions", "200")))
    ranged = stage(rows.repartitionByRange(n, key).withColumn("__p", F.spark_partition_id()), "ranges")
    sums = ranged.groupBy("__p").agg(*[F.sum(v).alias(f"__s_{v}") for v in values])  # a row for each range
    w = Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)
    before = sums.select("__p", *[F.coalesce(F.sum(f"__s_{v}").over(w), F.lit(0)).alias(f"__b_{v}") for v in values])
    inside = Window.partitionBy("__p").orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    for v in values:
        ranged = ranged.withColumn(f"__own_{v}", F.coalesce(F.sum(v).over(inside), F.lit(0)))
    out = ranged.join(F.broadcast(before), "__p")
    for v in values:
        out = out.withColumn("__before" if len(values) == 1 else f"__before_{v}", F.col(f"__own_{v}") + F.col(f"__b_{v}")).drop(f"__own_{v}", f"__b_{v}")
    return out.drop("__p")


def local_ranks(ids: DataFrame, col: str) -> DataFrame:
    """(id, rank): dense ranks from 0 in ascending order."""
    rows = ids.select(F.col(col).alias("id")).distinct().withColumn("one", F.lit(1))
    return running_sums(rows, "id", "one").select("id", F.col("__before").cast("long").alias("rank"))


def pack_csc(level: DataFrame) -> DataFrame:
    """(dst, n, offset, srcs): neighbours of each destination and where its run begins, destinations ascending.

    Offsets come from the counts alone; the neighbour lists never pass a window.
    """
    counts = level.groupBy("dst").agg(F.count("*").alias("n"))
    offsets = running_sums(counts, "dst", "n").select("dst", "n", F.col("__before").cast("long").alias("offset"))
    return offsets.join(level.groupBy("dst").agg(F.sort_array(F.collect_list("src")).alias("srcs")), "dst")


#: Ends whose lists may be broadcast.
BROADCAST_ENDS = 5_000_000


def _pack_paths(paths: Paths, types: int) -> DataFrame:
    """(root, __n0, ..., leaves): records of each type, and the leaves of all in order of type and leaves. Links meet whole lists of ends.

    Links are dealt by root first. Lists of up to ``BROADCAST_ENDS`` ends go to
    every task; more meet the links by their middle, eight bytes a record.
    """
    keys = ["type_rank", "mid"]
    lists = paths.ends.groupBy(*keys).agg(F.sort_array(F.collect_list("end")).alias("near"))
    n = int(lists.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))
    few = paths.ends.count() <= BROADCAST_ENDS
    rows = paths.links.repartition(n, "root").join(F.broadcast(lists), keys) if few else paths.links.join(lists.hint("merge"), keys)
    less = F.array_contains("near", F.col("root")).cast("int") if paths.simple else F.lit(0)
    rows = rows.withColumn("n", F.size("near") - less).where("n > 0")
    counts = [F.coalesce(F.sum(F.when(F.col("type_rank") == t, F.col("n"))), F.lit(0)).alias(f"__n{t}") for t in range(types)]
    g = rows.groupBy("root").agg(F.sort_array(F.collect_list(F.struct("type_rank", "mid", "near"))).alias("r"), *counts)
    ends = lambda x: F.filter(x["near"], lambda e: e != F.col("root")) if paths.simple else x["near"]
    each = F.transform("r", lambda x: F.flatten(F.transform(ends(x), lambda e: F.array(F.col("root"), x["mid"], e))))
    return g.select("root", *[f"__n{t}" for t in range(types)], F.flatten(each).alias("leaves"))


def pack_compact(h: DependencyHierarchy) -> DataFrame:
    """(root, type_offsets, leaf_offsets, leaves): instances sorted by type, so destinations of the upper gaps are implied."""
    if h.paths is not None:
        g, offsets = _pack_paths(h.paths, h.tree.types), [F.lit(0)]
        for t in range(h.tree.types):
            offsets.append(offsets[-1] + F.col(f"__n{t}").cast("int"))
        return g.select("root", F.array(*offsets).alias("type_offsets"), F.transform(F.sequence(F.lit(0), offsets[-1]), lambda i: i * 3).alias("leaf_offsets"), "leaves")
    recs = F.sort_array(F.collect_list(F.struct("type_rank", "leaves")))
    g = h.records.groupBy("root").agg(recs.alias("r"), *[F.count_if(F.col("type_rank") == t).alias(f"__n{t}") for t in range(h.tree.types)])
    counts = [F.col(f"__n{t}").cast("int") for t in range(h.tree.types)]
    offsets, total = [F.lit(0)], F.lit(0)
    for c in counts:
        total = total + c
        offsets.append(total)
    lengths = F.transform("r", lambda x: F.size(x["leaves"]))
    leaf_offsets = F.transform(F.sequence(F.lit(0), F.size("r")), lambda i: F.aggregate(F.slice(lengths, F.lit(1), i), F.lit(0), lambda a, b: a + b))
    if h.leaves_per_record:
        leaf_offsets = F.transform(F.sequence(F.lit(0), F.size("r")), lambda i: i * h.leaves_per_record)
    return g.select("root", F.array(*offsets).alias("type_offsets"), leaf_offsets.alias("leaf_offsets"), F.flatten(F.transform("r", lambda x: x["leaves"])).alias("leaves"))


def unpack(packed: DataFrame, tree: SchemaTree) -> DependencyHierarchy:
    """The records behind a compact layout.

    A record is cut out where its root's row is: no copy of that row, which is as
    long as the root has records, goes along with each of them.
    """

    def record(p, i):
        kind = F.size(F.filter(p["t"], lambda o: o <= i)) - 1
        at = F.sequence(F.get(p["o"], i), F.get(p["o"], i + 1) - 1)
        return F.struct(kind.alias("type_rank"), F.transform(at, lambda j: F.get(p["v"], j)).alias("leaves"))

    whole = F.array(F.struct(F.col("type_offsets").alias("t"), F.col("leaf_offsets").alias("o"), F.col("leaves").alias("v")))  # named once, so made once
    every = F.transform(whole, lambda p: F.transform(F.sequence(F.lit(0), F.size(p["o"]) - 2), lambda i: record(p, i)))
    each = packed.select("root", F.explode(F.get(every, F.lit(0))).alias("r"))
    return DependencyHierarchy(each.select("root", "r.type_rank", "r.leaves"), tree)


def hierarchy_size(h: DependencyHierarchy, graph: PropertyGraph) -> DataFrame:
    """(layout, elements, graph_elements, ratio): stored whole numbers of each layout against the graph in compressed columns.

    With L leaves, I instances, R roots, T types, V vertices, E edges:
    coordinates 2 (L + I + R T); all levels compressed (L + V + 1) + (2 I + 1) + R (2 T + 1);
    compact (L + V + 1) + (R T + 1) + tree nodes; graph E + V + 1. A flat hierarchy has only its leaf level.
    """
    sums = h.records.agg(F.sum(F.size("leaves")).cast("long").alias("L"), F.count("*").alias("I"), F.count_distinct("root").alias("R"))
    size = sums.crossJoin(graph.vertices.agg(F.count("*").alias("V"))).crossJoin(graph.edges.agg(F.count("*").alias("E")))  # one row each
    t, nodes = h.tree.types, h.tree.nodes
    if h.flat:
        forms = {"coo": "2 * L", "csc_all": "L + V + 1", "compact": "L + V + 1"}
    else:
        forms = {"coo": f"2 * (L + I + R * {t})", "csc_all": f"(L + V + 1) + (2 * I + 1) + R * {2 * t + 1}", "compact": f"(L + V + 1) + (R * {t} + 1) + {nodes}"}
    rows = F.explode(F.array(*[F.struct(F.lit(k).alias("layout"), F.expr(v).cast("long").alias("elements")) for k, v in forms.items()])).alias("s")
    out = size.select(rows, F.expr("E + V + 1").cast("long").alias("graph_elements"))
    return out.select("s.layout", "s.elements", "graph_elements", F.round(F.col("s.elements") / F.col("graph_elements"), 4).alias("ratio"))


class HierarchyCache:
    """Keeps selected hierarchies for as long as their layers allow: for one use ('layer'), an epoch, or the training.

    A hierarchy belongs to the selection that made it (``key``), to a graph and, if
    it is drawn anew each epoch, to that epoch; those of other epochs are let go.
    """

    SCOPES = ("layer", "epoch", "training")

    def __init__(self):
        self.held: dict[tuple, tuple[PropertyGraph, DependencyHierarchy]] = {}
        self.calls = 0

    def get(self, key: object, graph: PropertyGraph, epoch: int, reuse: str, make: Callable[[], DependencyHierarchy]) -> DependencyHierarchy:
        if reuse not in self.SCOPES:
            raise ValueError(reuse)
        full = (key, id(graph), epoch if reuse == "epoch" else None)
        if reuse == "layer" or full not in self.held:
            self.calls += 1
            h = make()
            if reuse == "layer":
                return h
            self.held = {k: v for k, v in self.held.items() if k[2] in (None, epoch)}
            self.held[full] = graph, replace(h, records=stage(h.records, "records"), paths=None)  # the graph stays, so its id does
        return self.held[full][1]
