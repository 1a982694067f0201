"""Layer programs: select neighbours, fold them, update the vertex. A model is a list of them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopfold.functions import vector as V
from hopfold.graph import PropertyGraph
from hopfold.operators import select as S
from hopfold.operators.folds import MEAN, SOFTMAX, SUM, Fold, fold_groups, with_empty
from hopfold.operators.hierarchy import DependencyHierarchy, HierarchyCache
from hopfold.operators.strategies import fold_hierarchy
from hopfold.operators.update import dense, update
from hopfold.staging import stage


@dataclass(frozen=True)
class LayerProgram:
    """``select(graph, epoch)`` gives a hierarchy; ``folds`` one rule a gap, deepest first; the update mixes and maps.

    ``reuse`` says how long a hierarchy may serve ('layer', 'epoch' or 'training'), and ``selection`` what it depends
    on: layers with equal selections share one. Without it a layer shares with those of the same ``select`` only.
    """

    name: str
    select: Callable[[PropertyGraph, int], DependencyHierarchy]
    folds: tuple[Fold, ...]
    d_in: int
    d_out: int
    combine: str = "add"
    act: str = "relu"
    indirect: bool = False
    reuse: str = "training"
    selection: tuple | None = None
    #: Layers of more than a dense map bring their own update: (own, folded, layer number) -> (vid, x).
    custom_update: Callable[[DataFrame, DataFrame, int], DataFrame] | None = None
    #: Folds that look at both ends of an edge bring their own: (hierarchy, features) -> (vid, x).
    custom_fold: Callable[[DependencyHierarchy, DataFrame], DataFrame] | None = None

    @property
    def selection_key(self) -> object:
        return self.select if self.selection is None else self.selection

    @property
    def in_width(self) -> int:
        return 2 * self.d_in if self.combine == "concat" else self.d_in


@dataclass
class GraphModel:
    layers: list[LayerProgram]
    cache: HierarchyCache = field(default_factory=HierarchyCache)

    def __post_init__(self):
        for a, b in zip(self.layers, self.layers[1:], strict=False):
            if a.d_out != b.d_in:
                raise ValueError(f"layer {a.name} gives {a.d_out} values, layer {b.name} takes {b.d_in}")


def classify(p: LayerProgram) -> str:
    """direct or indirect neighbours, flat or hierarchical fold."""
    return ("indirect" if p.indirect else "direct") + "-" + ("flat" if len(p.folds) == 1 else "hierarchical")


def conv_sum(d_in: int, d_out: int) -> LayerProgram:
    return LayerProgram("conv_sum", lambda g, _: S.select_direct(g), (SUM,), d_in, d_out, selection=("direct", "in"))


def _norm_edges(g: PropertyGraph, _: int) -> DependencyHierarchy:
    loops = g.vertices.select(F.col("vid").alias("src"), F.col("vid").alias("dst"))
    e = g.edges.select("src", "dst").distinct().unionByName(loops)
    deg = e.groupBy("dst").agg(F.count("*").alias("n"))
    both = e.join(deg.select("dst", F.col("n").alias("nd")), "dst").join(deg.select(F.col("dst").alias("src"), F.col("n").alias("ns")), "src")
    rows = both.select(F.col("dst").alias("root"), F.lit(0).alias("type_rank"), F.array("src").alias("leaves"), (1.0 / F.sqrt(F.col("nd") * F.col("ns"))).alias("weight"))
    return DependencyHierarchy(rows, flat=True, leaves_per_record=1)


def conv_norm(d_in: int, d_out: int) -> LayerProgram:
    """Sum weighted by 1 / sqrt of both degrees, with a loop at each vertex (symmetric graphs)."""
    return LayerProgram("conv_norm", _norm_edges, (Fold("weighted_sum", linear=True),), d_in, d_out, combine="none", selection=("normed",))


def gin(d_in: int, d_out: int, eps: float = 0.1) -> LayerProgram:
    """(1 + eps) h + a through a two-layer map."""

    def mix(own: DataFrame, folded: DataFrame, layer: int) -> DataFrame:
        a = with_empty(folded, own, d_in).select("vid", F.col("x").alias("a"))
        rows = own.join(a, "vid").select("vid", V.add(V.scale(F.col("x"), 1 + eps), F.col("a")).alias("x"))
        return dense(dense(rows, V.weights(layer, d_in, d_in)), V.weights(layer + 10, d_in, d_out))

    return LayerProgram("gin", lambda g, _: S.select_direct(g), (SUM,), d_in, d_out, custom_update=mix, selection=("direct", "in"))


def gated(d_in: int, d_out: int, unit: float = 0.01) -> LayerProgram:
    """Each neighbour passes a gate that looks at both ends: sigmoid(A h_dst + B h_src) times h_src, summed."""

    def fold(h: DependencyHierarchy, x: DataFrame) -> DataFrame:
        pairs = h.records.select(F.col("root").alias("vid"), F.get("leaves", F.lit(0)).alias("leaf"))
        rows = pairs.join(x.select(F.col("vid").alias("leaf"), F.col("x").alias("xs")), "leaf").join(x.select("vid", F.col("x").alias("xd")), "vid")
        return fold_groups(gate(rows, d_in, unit), ["vid"], SUM, d_in)

    return LayerProgram("gated", lambda g, _: S.select_direct(g), (SUM,), d_in, d_out, custom_fold=fold, selection=("direct", "in"))


def gate(rows: DataFrame, d: int, unit: float) -> DataFrame:
    """(vid, x) from (vid, xs, xd): the gated source vector; gate weights are the test weights of layers 20 and 21."""
    a, b = V.weights(20, d, d), V.weights(21, d, d)
    mixed = V.add(V.matmul(F.col("xd"), a), V.matmul(F.col("xs"), b))
    gates = V.activate(V.scale(mixed, unit), "sigmoid")
    return rows.select("vid", F.zip_with(gates, "xs", lambda s, v: s * v).alias("x"))


def walk_importance(d_in: int, d_out: int, walks: int = 10, hops: int = 3, top_k: int = 10, seed: int = 42) -> LayerProgram:
    return LayerProgram("walk_importance", lambda g, epoch: S.select_walks(g, walks, hops, top_k, seed, epoch), (SUM,), d_in, d_out, combine="concat", indirect=True, reuse="epoch", selection=("walks", walks, hops, top_k, seed))


def metapath(d_in: int, d_out: int, patterns=S.SHOP_PATTERNS, folds=(MEAN, SOFTMAX, MEAN)) -> LayerProgram:
    return LayerProgram("metapath", lambda g, _: S.select_metapaths(g, patterns), tuple(folds), d_in, d_out, combine="none", indirect=True, selection=("metapaths", tuple(patterns)))


def anchor_set(d_in: int, d_out: int, k: int = 3, size: int = 5) -> LayerProgram:
    """Sets are folded once and joined to every root; k of them fold in the row."""

    def fold(h: DependencyHierarchy, x: DataFrame) -> DataFrame:
        inner = F.broadcast(h.shared).join(x.withColumnRenamed("vid", "leaf"), "leaf")  # k * size rows
        means = fold_groups(inner, ["set_no"], MEAN, d_in)
        total = means.groupBy().agg(*[F.sum(F.get("x", F.lit(i))).alias(f"s{i}") for i in range(d_in)])
        row = total.select(F.array(*[F.col(f"s{i}") for i in range(d_in)]).alias("x"))
        return x.select("vid").crossJoin(F.broadcast(row))  # one row: the sets are the same for all roots

    return LayerProgram("anchor_set", lambda g, _: S.select_anchor_sets(g, k, size), (MEAN, SUM), d_in, d_out, combine="concat", indirect=True, custom_fold=fold, selection=("anchors", k, size))


def distance_ring(d_in: int, d_out: int, k: int = 3) -> LayerProgram:
    return LayerProgram("distance_ring", lambda g, _: S.select_rings(g, k), (SUM, MEAN, SUM), d_in, d_out, combine="concat", indirect=True, selection=("rings", k))


def direct_by_type(d_in: int, d_out: int) -> LayerProgram:
    return LayerProgram("direct_by_type", lambda g, _: S.select_direct_by_type(g), (SUM, SUM, MEAN), d_in, d_out, selection=("direct_by_type",))


def run_layer(p: LayerProgram, g: PropertyGraph, x: DataFrame, layer: int, w: V.Matrix | None = None, strategy: str = "hybrid", epoch: int = 0, cache: HierarchyCache | None = None) -> DataFrame:
    """(vid, x) of all vertices of ``x`` after one layer."""
    h = cache.get(p.selection_key, g, epoch, p.reuse, lambda: p.select(g, epoch)) if cache else p.select(g, epoch)
    folded = p.custom_fold(h, x) if p.custom_fold else fold_hierarchy(h, x, p.folds, p.d_in, strategy)
    if p.custom_update:
        return p.custom_update(x, folded, layer)
    return update(x, folded, w or V.weights(layer, p.in_width, p.d_out), p.combine, p.act)


def forward(model: GraphModel, g: PropertyGraph, x: DataFrame, weights: list[V.Matrix] | None = None, strategy: str = "hybrid", epoch: int = 0, cut: bool = True) -> DataFrame:
    """All layers; layer k reads what layer k - 1 wrote. ``cut`` stages the vectors before and between layers: a table
    knows its size, so small features are broadcast to the folds and large ones are not."""
    x = stage(x, "features") if cut else x
    for k, p in enumerate(model.layers, 1):
        x = run_layer(p, g, x, k, weights[k - 1] if weights else None, strategy, epoch, model.cache)
        if cut and k < len(model.layers):
            x = stage(x, "layer")
    return x
