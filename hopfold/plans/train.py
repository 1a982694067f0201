"""Training of models of layer programs: loss, gradients of every fold on the way back, epochs, mini-batches.

Weights stay on the driver (d_in * d_out numbers a layer); vectors never leave
the executors. A mini-batch step computes the closure of its roots only: the
records of the last layer are those of the batch, those of the layer below are
of their leaves, and so on down.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopfold.functions import vector as V
from hopfold.graph import PropertyGraph
from hopfold.operators.folds import MEAN, SUM, Fold, fold_groups
from hopfold.operators.hierarchy import DependencyHierarchy
from hopfold.operators.strategies import fold_hierarchy, instance_vectors
from hopfold.operators.update import combined, dense
from hopfold.plans.layers import GraphModel, LayerProgram
from hopfold.session import ship
from hopfold.staging import stage


def loss_ce(logits: DataFrame, labels: DataFrame) -> DataFrame:
    """(n, loss, accuracy): softmax cross-entropy over the labelled vertices."""
    j = logits.join(labels, "vid").select("label", "x", V.softmax(F.col("x")).alias("p"))
    nll = -F.log(F.get("p", F.col("label").cast("int")))
    hit = (F.array_position("x", F.array_max("x")) - 1 == F.col("label")).cast("double")
    return j.agg(F.count("*").alias("n"), F.avg(nll).alias("loss"), F.avg(hit).alias("accuracy"))


def predict(logits: DataFrame) -> DataFrame:
    """(vid, cls): place of the greatest logit."""
    return logits.select("vid", (F.array_position("x", F.array_max("x")) - 1).cast("long").alias("cls"))


def grad_w(rows: DataFrame, n_in: int, n_out: int) -> DataFrame:
    """(i, j, val): sum over vertices of the outer product of (input, delta) rows; one matrix a task, then a sum."""
    ship(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        acc = np.zeros((n_in, n_out))
        for b in batches:
            acc += np.array(b.column(0).to_pylist(), float).reshape(-1, n_in).T @ np.array(b.column(1).to_pylist(), float).reshape(-1, n_out)
        i, j = np.indices(acc.shape)
        yield pa.RecordBatch.from_arrays([pa.array(i.ravel()), pa.array(j.ravel()), pa.array(acc.ravel())], names=["i", "j", "val"])

    return rows.select("a", "delta").mapInArrow(run, "i long, j long, val double").groupBy("i", "j").agg(F.sum("val").alias("val"))


def grad_fold_sum(pairs: DataFrame, delta: DataFrame, d: int) -> DataFrame:
    """Gradient to the sources of a sum fold: the deltas of its destinations, along the edges backwards."""
    rows = pairs.join(delta.select(F.col("vid").alias("dst"), "x"), "dst").withColumnRenamed("src", "vid")
    return fold_groups(rows, ["vid"], SUM, d)


def grad_fold_mean(pairs: DataFrame, delta: DataFrame, d: int) -> DataFrame:
    n = pairs.groupBy("dst").agg(F.count("*").alias("n"))
    scaled = delta.join(n.withColumnRenamed("dst", "vid"), "vid").select("vid", V.scale(F.col("x"), 1.0 / F.col("n")).alias("x"))
    return grad_fold_sum(pairs, scaled, d)


def grad_fold_max(pairs: DataFrame, features: DataFrame, delta: DataFrame, d: int) -> DataFrame:
    """The delta of each dimension goes to the smallest source that has the maximum."""
    rows = pairs.join(features.select(F.col("vid").alias("src"), "x"), "src")
    best = rows.groupBy("dst").agg(*[F.max_by("src", F.struct(F.get("x", F.lit(i)), -F.col("src"))).alias(f"b{i}") for i in range(d)])
    hit = best.join(delta.select(F.col("vid").alias("dst"), F.col("x").alias("g")), "dst")
    cells = F.explode(F.array(*[F.struct(F.col(f"b{i}").alias("vid"), F.array(*[F.get("g", F.lit(i)) if k == i else F.lit(0.0) for k in range(d)]).alias("x")) for i in range(d)]))
    return fold_groups(hit.select(cells.alias("c")).select("c.vid", "c.x"), ["vid"], SUM, d)


def grad_fold_softmax(pairs: DataFrame, features: DataFrame, delta: DataFrame, d: int) -> DataFrame:
    """For y = sum of s x with s = softmax(x): dy/dx = s (1 + x - y), in each dimension."""
    from hopfold.operators.folds import SOFTMAX

    rows = pairs.join(features.select(F.col("vid").alias("src"), "x"), "src")
    y = fold_groups(rows, ["dst"], SOFTMAX, d).withColumnRenamed("x", "y")
    top = rows.groupBy("dst").agg(*[F.max(F.get("x", F.lit(i))).alias(f"m{i}") for i in range(d)])
    z = rows.join(top, "dst").groupBy("dst").agg(*[F.first(f"m{i}").alias(f"m{i}") for i in range(d)], *[F.sum(F.exp(F.get("x", F.lit(i)) - F.col(f"m{i}"))).alias(f"z{i}") for i in range(d)])
    all_rows = rows.join(z, "dst").join(y, "dst").join(delta.select(F.col("vid").alias("dst"), F.col("x").alias("g")), "dst")
    cols = []
    for i in range(d):
        x, yi, g = F.get("x", F.lit(i)), F.get("y", F.lit(i)), F.get("g", F.lit(i))
        s = F.exp(x - F.col(f"m{i}")) / F.col(f"z{i}")
        cols.append(g * s * (1.0 + x - yi))
    return fold_groups(all_rows.select(F.col("src").alias("vid"), F.array(*cols).alias("x")), ["vid"], SUM, d)


def grad_nested(h: DependencyHierarchy, x: DataFrame, folds: tuple[Fold, ...], delta: DataFrame, d: int) -> DataFrame:
    """Gradient to the leaves of a nested fold: sum or mean of leaves, sum, mean or softmax inside types, sum or mean over types.

    Softmax is y = sum of s v with s = softmax(v), so dy/dv = s (1 + v - y) in each dimension.
    """
    deep, middle, top = folds
    if h.tree.levels or deep.kind not in ("sum", "mean") or middle.kind not in ("sum", "mean", "softmax") or top.kind not in ("sum", "mean"):
        raise ValueError("no gradient for these folds")
    kinds = h.records.select("root", "type_rank").distinct()
    here = delta.select(F.col("vid").alias("root"), F.col("x").alias("g"))
    if top.kind == "mean":
        here = here.join(kinds.groupBy("root").agg(F.count("*").alias("k")), "root").select("root", V.scale(F.col("g"), 1.0 / F.col("k")).alias("g"))
    cell = ["root", "type_rank"]
    if middle.kind == "softmax":
        inst = stage(instance_vectors(h, x, deep, d).join(here.select("root"), "root", "left_semi"), "instances")
        v = V.items(F.col("x"), d)
        tops = inst.groupBy(*cell).agg(*[F.max(v[i]).alias(f"m{i}") for i in range(d)])
        e = [F.exp(v[i] - F.col(f"m{i}")) for i in range(d)]
        sums = inst.join(tops, cell).groupBy(*cell, *[f"m{i}" for i in range(d)]).agg(*[F.sum(e[i]).alias(f"z{i}") for i in range(d)], *[F.sum(v[i] * e[i]).alias(f"t{i}") for i in range(d)])
        rows = inst.join(sums, cell).join(here, "root")
        back = F.array(*[F.get("g", F.lit(i)) * e[i] / F.col(f"z{i}") * (1.0 + v[i] - F.col(f"t{i}") / F.col(f"z{i}")) for i in range(d)])
    else:
        rows = h.records.join(here, "root")
        back = F.col("g")
        if middle.kind == "mean":
            rows = rows.join(h.records.groupBy(*cell).agg(F.count("*").alias("n")), cell)
            back = V.scale(back, 1.0 / F.col("n"))
    back = V.scale(back, 1.0 / F.size("leaves")) if deep.kind == "mean" else back
    return fold_groups(rows.select("leaves", back.alias("x")).select(F.explode("leaves").alias("vid"), "x"), ["vid"], SUM, d)


def fold_gradient(p: LayerProgram, h: DependencyHierarchy, x: DataFrame, delta: DataFrame) -> DataFrame:
    """(vid, x): what the deltas of a layer's folded vectors (vid, x) are for the vectors it read."""
    if p.custom_fold or p.custom_update:
        raise ValueError(f"{p.name} brings its own fold or update and no gradient")
    if not h.flat:
        return grad_nested(h, x, p.folds, delta, p.d_in)
    pairs = h.records.select(F.get("leaves", F.lit(0)).alias("src"), F.col("root").alias("dst"))
    kind = p.folds[0].kind
    if kind == "sum":
        return grad_fold_sum(pairs, delta, p.d_in)
    if kind == "mean":
        return grad_fold_mean(pairs, delta, p.d_in)
    if kind == "max":
        return grad_fold_max(pairs, x, delta, p.d_in)
    if kind == "softmax":
        return grad_fold_softmax(pairs, x, delta, p.d_in)
    raise ValueError(f"no gradient for {kind}")


@dataclass
class LayerRun:
    """What one layer's pass leaves for the way back."""

    program: LayerProgram
    hierarchy: DependencyHierarchy
    own: DataFrame
    mixed: DataFrame
    out: DataFrame


@dataclass
class TrainResult:
    weights: list[list[list[float]]]
    #: One entry a step: epoch, step, loss, accuracy, roots, seconds, and seconds of select, fold, update and backward.
    history: list[dict] = field(default_factory=list)


class _Clock:
    def __init__(self):
        self.spent = dict.fromkeys(("select", "fold", "update", "backward"), 0.0)

    def __call__(self, name: str, work):
        began = time.time()
        out = work()
        self.spent[name] += time.time() - began
        return out


def closure(hierarchies: list[DependencyHierarchy], roots: DataFrame) -> list[DataFrame]:
    """(vid) of the vertices whose vectors each layer must give for ``roots``, from the features up."""
    needs = [roots.select("vid").distinct()]
    for h in reversed(hierarchies):
        mine = h.records.join(needs[0].withColumnRenamed("vid", "root"), "root", "left_semi")
        needs.insert(0, stage(needs[0].unionByName(mine.select(F.explode("leaves").alias("vid"))).distinct(), "closure"))
    return needs


def run_forward(model: GraphModel, g: PropertyGraph, x: DataFrame, ws: list, epoch: int, clock: _Clock, roots: DataFrame | None = None, strategy: str = "hybrid") -> list[LayerRun]:
    """All layers, the last one without activation; with ``roots`` only what they depend on."""
    held = [clock("select", lambda p=p: model.cache.get(p.selection_key, g, epoch, p.reuse, lambda: p.select(g, epoch))) for p in model.layers]
    if roots is not None:
        needs = clock("select", lambda: closure(held, roots))
        held = [replace(h, records=stage(h.records.join(need.withColumnRenamed("vid", "root"), "root", "left_semi"), "records")) for h, need in zip(held, needs[1:], strict=True)]
        x = x.join(needs[0], "vid", "left_semi")
    runs = []
    for k, (p, h) in enumerate(zip(model.layers, held, strict=True)):
        folded = clock("fold", lambda p=p, h=h, x=x: stage(fold_hierarchy(h, x, p.folds, p.d_in, strategy), "folded"))
        own = x if roots is None else x.join(needs[k + 1], "vid", "left_semi")
        mixed = clock("update", lambda p=p, own=own, folded=folded: stage(combined(own, folded, p.d_in, p.combine), "mixed"))
        act = "identity" if k == len(model.layers) - 1 else "relu"
        out = clock("update", lambda k=k, mixed=mixed, act=act: stage(dense(mixed, ws[k].tolist(), act), "layer"))
        runs.append(LayerRun(p, h, x, mixed, out))
        x = out
    return runs


def backward(runs: list[LayerRun], ws: list, delta: DataFrame) -> list:
    """Gradients of the weights of every layer, from the deltas (vid, x) of the last layer's output."""
    grads = [np.zeros_like(w) for w in ws]
    for k in range(len(runs) - 1, -1, -1):
        p = runs[k].program
        cells = grad_w(runs[k].mixed.join(delta.select("vid", F.col("x").alias("delta")), "vid").select(F.col("x").alias("a"), "delta"), p.in_width, p.d_out)
        for r in cells.collect():  # d_in * d_out numbers
            grads[k][r["i"], r["j"]] = r["val"]
        if not k:
            break
        down = stage(dense(delta, ws[k].T.tolist(), "identity"), "delta")
        own = folded = down
        if p.combine == "concat":
            own, folded = (down.select("vid", F.slice("x", 1 + at, p.d_in).alias("x")) for at in (0, p.d_in))
        total = fold_gradient(p, runs[k].hierarchy, runs[k].own, folded)
        if p.combine != "none":
            total = fold_groups(total.unionByName(own), ["vid"], SUM, p.d_in)
        below = runs[k - 1].out.select("vid", F.col("x").alias("o"))
        delta = stage(total.join(below, "vid").select("vid", F.zip_with("x", "o", lambda d, o: F.when(o > 0, d).otherwise(0.0)).alias("x")), "delta")
    return grads


def train_model(
    model: GraphModel, g: PropertyGraph, x: DataFrame, labels: DataFrame, epochs: int = 10, lr: float = 0.5, seed: int = 1, batches: int | None = None, weights: list[V.Matrix] | None = None, strategy: str = "hybrid"
) -> TrainResult:
    """Gradient steps on the softmax cross-entropy of the labelled vertices: one a epoch over the whole graph, or one for
    each of ``batches`` hash batches of the labelled vertices, over the closure of the batch."""
    x = stage(x.select("vid", "x"), "x0")
    start = weights or [V.xavier(p.in_width, p.d_out, seed + k) for k, p in enumerate(model.layers)]
    ws = [np.array(w, float) for w in start]
    classes = model.layers[-1].d_out
    one_hot = F.transform(F.sequence(F.lit(0), F.lit(classes - 1)), lambda i: F.when(i == F.col("label"), 1.0).otherwise(0.0))
    result = TrainResult([])
    for epoch in range(epochs):
        for step in range(batches or 1):
            began, clock = time.time(), _Clock()
            chosen = labels if not batches else labels.where(F.pmod(F.xxhash64("vid"), F.lit(batches)) == step)
            runs = run_forward(model, g, x, ws, epoch, clock, chosen if batches else None, strategy)
            logits = runs[-1].out
            stats = loss_ce(logits, chosen).first()
            delta = logits.join(chosen, "vid").select("vid", V.scale(V.sub(V.softmax(F.col("x")), one_hot), 1.0 / max(1, stats["n"])).alias("x"))
            grads = clock("backward", lambda runs=runs, delta=delta: backward(runs, ws, stage(delta, "delta")))
            ws = [w - lr * grad for w, grad in zip(ws, grads, strict=True)]
            read = runs[0].own.count() if batches else None
            result.history.append({"epoch": epoch, "step": step, "loss": stats["loss"], "accuracy": stats["accuracy"], "read": read, "seconds": time.time() - began} | clock.spent)
    result.weights = [w.tolist() for w in ws]
    return result


def convolution(widths: list[int], fold: Fold = MEAN) -> GraphModel:
    """Layers that add the own vector and the fold of the distinct in-neighbours."""

    def select(g: PropertyGraph, _: int) -> DependencyHierarchy:
        pairs = g.edges.select("src", "dst").distinct()
        return DependencyHierarchy(pairs.select(F.col("dst").alias("root"), F.lit(0).alias("type_rank"), F.array("src").alias("leaves")), flat=True, leaves_per_record=1)

    return GraphModel([LayerProgram("convolution", select, (fold,), a, b, selection=("distinct",)) for a, b in zip(widths, widths[1:], strict=False)])


def train(g: PropertyGraph, x: DataFrame, labels: DataFrame, widths: list[int], epochs: int = 10, lr: float = 0.5, fold=MEAN, seed: int = 1, batches: int | None = None) -> TrainResult:
    """A convolution model of the given widths, trained over the whole graph or in mini-batches."""
    return train_model(convolution(widths, fold), g, x, labels, epochs, lr, seed, batches)


def export_embeddings(x: DataFrame, path: str) -> None:
    x.write.parquet(path)


def cluster(x: DataFrame, k: int, rounds: int = 5, d: int = 64) -> DataFrame:
    """(vid, cls) by k-means from hash-drawn centres; a round is one pass with k * d numbers back to the driver."""
    from hopfold.functions.rng import draw

    centres = [r["x"] for r in x.orderBy(draw(F.col("vid"), "centre"), "vid").limit(k).collect()]
    for _ in range(rounds):
        near = _assign(x, centres)
        means = fold_groups(near, ["cls"], MEAN, d).collect()
        for r in means:
            centres[r["cls"]] = r["x"]
    return _assign(x, centres).select("vid", "cls")


def _assign(x: DataFrame, centres: list[list[float]]) -> DataFrame:
    c = np.array(centres)
    half = (c**2).sum(axis=1) / 2
    scores = V.matmul(F.col("x"), (-c.T).tolist(), half.tolist())
    return x.select("vid", "x", scores.alias("s")).select("vid", "x", (F.array_position("s", F.array_min("s")) - 1).cast("int").alias("cls"))
