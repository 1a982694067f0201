"""Folds, strategies and gradients against plain Python, and the shape of plans."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from hopfold import graph as G
from hopfold.functions import vector as V
from hopfold.operators import folds as Fo
from hopfold.operators import hierarchy as H
from hopfold.operators import select as S
from hopfold.operators import strategies as X
from hopfold.plans import layers as L
from hopfold.plans import train as T

PATTERNS = ((0, 1, 3), (0, 2, 1))


def vectors(df):
    return {r["vid"]: np.array(r["x"]) for r in df.collect()}


@pytest.fixture(scope="module")
def toy(spark):
    g = G.toy(spark)
    x = g.vertices.select("vid", F.array(F.col("vid") * 0.5, 7.0 - F.col("vid"), F.sin("vid")).alias("x"))
    return g.with_features(x, 3)


def brute(fold, rows):
    a = np.array(rows)
    if fold == "softmax":
        e = np.exp(a - a.max(axis=0))
        return (a * e).sum(axis=0) / e.sum(axis=0)
    return {"sum": a.sum, "mean": a.mean, "max": a.max, "min": a.min}[fold](axis=0)


@pytest.mark.parametrize("strategy", X.STRATEGIES)
@pytest.mark.parametrize("middle", ["softmax", "mean"])
def test_nested_folds_equal_plain_python(spark, toy, strategy, middle):
    h = S.select_metapaths(toy, PATTERNS)
    x = vectors(toy.features)
    want: dict = {}
    for r in h.records.collect():
        want.setdefault(r["root"], {}).setdefault(r["type_rank"], []).append(brute("mean", [x[v] for v in r["leaves"]]))
    got = vectors(X.fold_hierarchy(h, toy.features, (Fo.MEAN, Fo.Fold(middle), Fo.MEAN), 3, strategy))
    assert set(got) == set(want)
    for v, types in want.items():
        np.testing.assert_allclose(got[v], brute("mean", [brute(middle, t) for t in types.values()]), atol=1e-9)


@pytest.mark.parametrize("kind", ["sum", "mean", "max", "min", "softmax"])
def test_flat_folds_ignore_order(spark, toy, kind):
    h = S.select_direct(toy)
    a = vectors(X.fold_hierarchy(h, toy.features, (Fo.Fold(kind),), 3))
    shuffled = H.DependencyHierarchy(h.records.orderBy(F.rand(3)), flat=True, leaves_per_record=1)
    b = vectors(X.fold_hierarchy(shuffled, toy.features, (Fo.Fold(kind),), 3))
    for v in a:
        np.testing.assert_allclose(a[v], b[v], atol=1e-9)


def test_softmax_is_stable_for_large_values(spark):
    rows = spark.createDataFrame([(1, [900.0]), (1, [900.0]), (2, [5.0])], "vid long, x array<double>")
    assert vectors(Fo.fold_groups(rows, ["vid"], Fo.SOFTMAX, 1)) == {1: np.array([900.0]), 2: np.array([5.0])}


def test_roots_without_neighbours(spark, toy):
    none = spark.createDataFrame([], "vid long, x array<double>")
    zero = vectors(Fo.with_empty(none, toy.vertices, 3))
    assert len(zero) == 9 and all((v == 0).all() for v in zero.values())
    assert Fo.with_empty(none, toy.vertices, 3, "null").where("x is null").count() == 9


def test_widths_and_fold_counts_are_checked(spark, toy):
    with pytest.raises(ValueError):
        L.GraphModel([L.conv_sum(4, 3), L.conv_sum(4, 4)])
    with pytest.raises(ValueError):
        X.fold_hierarchy(S.select_direct(toy), toy.features, (Fo.SUM, Fo.SUM, Fo.SUM), 3)
    with pytest.raises(ValueError):
        H.build_hierarchy(spark.createDataFrame([(1, 4, [2])], "root long, type_rank int, leaves array<long>"), H.SchemaTree(PATTERNS))


def test_rings_part_the_ball(spark, toy):
    rows = S.ring_pairs(toy, 3).collect()
    assert len({(r["root"], r["leaf"]) for r in rows}) == len(rows)
    assert all(r["root"] != r["leaf"] for r in rows)


def test_walks_repeat_for_a_seed_and_differ_between_epochs(spark, toy):
    a, b, c = (sorted(S.walk_traces(toy, 5, 3, epoch=e).collect()) for e in (0, 0, 1))
    assert a == b and a != c


def test_hierarchies_serve_as_long_as_their_layers_allow(spark, toy):
    for reuse, calls in (("layer", 4), ("epoch", 2), ("training", 1)):
        cache = H.HierarchyCache()
        for epoch in (0, 0, 1, 1):
            cache.get("m", toy, epoch, reuse, lambda e=epoch: S.select_walks(toy, 2, 2, 3, epoch=e))
        assert cache.calls == calls and len(cache.held) == min(1, 4 - calls)
    cache = H.HierarchyCache()
    with pytest.raises(ValueError):
        cache.get("m", toy, 0, "always", lambda: None)


def test_forward_draws_walks_anew_each_epoch_and_tells_layers_apart(spark, toy):
    def build():
        return L.GraphModel([L.walk_importance(3, 3, walks=4, hops=2, top_k=2), L.walk_importance(3, 3, walks=4, hops=2, top_k=5), L.walk_importance(3, 3, walks=4, hops=2, top_k=2)])

    model = build()
    runs = [vectors(L.forward(model, toy, toy.features, epoch=e)) for e in (0, 0, 1)]
    assert model.cache.calls == 4  # two different layers, two epochs; equal layers share one
    fresh = [vectors(L.forward(build(), toy, toy.features, epoch=e)) for e in (0, 0, 1)]
    for got, want in zip(runs, fresh, strict=True):
        for v in want:
            np.testing.assert_allclose(got[v], want[v], atol=1e-9)
    assert any(not np.allclose(runs[0][v], runs[2][v]) for v in runs[0])
    meta = L.GraphModel([L.metapath(3, 3, PATTERNS), L.metapath(3, 3, PATTERNS), L.metapath(3, 3, PATTERNS[:1])])
    for e in (0, 1):
        L.forward(meta, toy, toy.features, epoch=e)
    assert meta.cache.calls == 2  # kept for the training
    L.forward(meta, G.toy(spark).with_features(toy.features, 3), toy.features)
    assert meta.cache.calls == 4  # another graph


UNEVEN = (((0, 1), (2,), (3, 4, 5)), (((0, 2), (1,)),))


@pytest.mark.parametrize("tops", [("mean",), ("max", "mean", "sum"), ("sum", "min", "concat"), ("softmax", "mean", "max")])
@pytest.mark.parametrize("middle", ["softmax", "mean", "max"])
def test_strategies_agree_on_uneven_deep_trees(spark, tops, middle):
    """Five levels of folds over types that some roots lack, against plain Python."""
    rng = np.random.default_rng(2)
    records = [(r, t, [i, *map(int, rng.integers(0, 9, size=2))]) for r in range(7) for t in range(6) for i in range(int(rng.integers(0, 4)) if r else t % 2)]
    x = {v: rng.normal(size=2) * 3 for v in range(9)}
    features = spark.createDataFrame([(v, [float(q) for q in a]) for v, a in x.items()], "vid long, x array<double>")
    tree = H.SchemaTree(tuple((0, t, 0) for t in range(6)), *UNEVEN)
    h = H.DependencyHierarchy(spark.createDataFrame(records, "root long, type_rank int, leaves array<long>"), tree, leaves_per_record=3)
    folds = (Fo.MEAN, Fo.Fold(middle), *[Fo.Fold(k) for k in tops])
    want = {}
    for root in {r for r, _, _ in records}:
        slots = [[brute("mean", [x[v] for v in leaves]) for r, t, leaves in records if (r, t) == (root, k)] for k in range(6)]
        now = [brute(middle, s) if s else None for s in slots]
        ups = list(tops) * 3 if len(tops) == 1 else tops
        for level, how in zip(tree.levels, ups, strict=False):
            now = [brute(how, [now[t] for t in group if now[t] is not None]) if any(now[t] is not None for t in group) else None for group in level]
        want[root] = np.concatenate([np.zeros(2) if v is None else v for v in now]) if ups[-1] == "concat" else brute(ups[-1], [v for v in now if v is not None])
    for strategy in X.STRATEGIES:
        got = vectors(X.fold_hierarchy(h, features, folds, 2, strategy))
        assert set(got) == set(want)
        for v, a in want.items():
            np.testing.assert_allclose(got[v], a, atol=1e-9)


def test_softmax_and_attention_need_no_window(spark, toy):
    h = S.select_metapaths(toy, PATTERNS)
    for middle in (Fo.SOFTMAX, Fo.attention((0.1, 0.2, -0.3))):
        plan = X.fold_hierarchy(h, toy.features, (Fo.MEAN, middle, Fo.MEAN), 3, "hybrid")._jdf.queryExecution().executedPlan().toString()
        assert "Window" not in plan and "partial_max" in plan and "partial_sum" in plan


def test_the_graph_is_not_read_after_selection(spark, toy, tmp_path):
    toy.edges.write.parquet(f"{tmp_path}/edges")
    g = G.PropertyGraph(toy.vertices, spark.read.parquet(f"{tmp_path}/edges"), toy.features, 3)
    cache = H.HierarchyCache()
    p = L.metapath(3, 3, PATTERNS)
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert f"{tmp_path}/edges" in plan(p.select(g, 0).records)
    assert f"{tmp_path}/edges" not in plan(L.run_layer(p, g, g.features, 1, cache=cache))


def test_one_type_needs_no_fold_above_it(spark, toy):
    h = S.select_metapaths(toy, PATTERNS[:1])
    assert h.tree.single
    a, b = (vectors(X.fold_hierarchy(h, toy.features, (Fo.MEAN, Fo.SUM, Fo.MEAN), 3, k)) for k in ("scatter_fused", "hybrid"))
    assert set(a) == set(b)
    for v in a:
        np.testing.assert_allclose(a[v], b[v], atol=1e-9)


def test_offsets_and_ranks_go_over_ranges(spark):
    pairs = [(d, s) for d in range(40) for s in range(d % 5)] + [(7, s) for s in range(200)]
    level = spark.createDataFrame(pairs, "dst long, src long")
    runs: dict = {}
    for d, s in pairs:
        runs.setdefault(d, []).append(s)
    before = 0
    got = {r["dst"]: r for r in H.pack_csc(level).collect()}
    for d in sorted(runs):
        assert (got[d]["n"], got[d]["offset"], got[d]["srcs"]) == (len(runs[d]), before, sorted(runs[d]))
        before += len(runs[d])


@pytest.mark.parametrize("kind", ["sum", "mean", "max", "softmax"])
def test_gradients_match_differences(spark, toy, kind):
    pairs = toy.edges.select("src", "dst").collect()
    x0 = vectors(toy.features)
    g0 = {v: np.cos(np.arange(3) + v) for v in x0}

    def value(x):
        into: dict = {}
        for p in pairs:
            into.setdefault(p["dst"], []).append(x[p["src"]])
        return sum((g0[v] * brute(kind, rows)).sum() for v, rows in into.items())

    delta = spark.createDataFrame([(int(v), [float(q) for q in g]) for v, g in g0.items()], "vid long, x array<double>")
    e = toy.edges.select("src", "dst")
    got = vectors({"sum": lambda: T.grad_fold_sum(e, delta, 3), "mean": lambda: T.grad_fold_mean(e, delta, 3), "max": lambda: T.grad_fold_max(e, toy.features, delta, 3), "softmax": lambda: T.grad_fold_softmax(e, toy.features, delta, 3)}[kind]())
    for v in (0, 3, 5):
        for i in range(3):
            up, down = ({k: a.copy() for k, a in x0.items()} for _ in range(2))
            up[v][i] += 1e-5
            down[v][i] -= 1e-5
            want = (value(up) - value(down)) / 2e-5
            assert abs(got.get(v, np.zeros(3))[i] - want) < 1e-4


def _loss(model, g, x, labels, ws):
    clock = T._Clock()
    return T.loss_ce(T.run_forward(model, g, x, ws, 0, clock)[-1].out, labels).first()["loss"]


@pytest.mark.parametrize(
    "build",
    [
        lambda: [L.walk_importance(3, 3, walks=3, hops=2, top_k=3), L.walk_importance(3, 2, walks=3, hops=2, top_k=3)],
        lambda: [L.metapath(3, 3, PATTERNS), L.metapath(3, 2, PATTERNS)],
        lambda: [L.metapath(3, 3, PATTERNS, (Fo.SUM, Fo.MEAN, Fo.SUM)), L.conv_sum(3, 2)],
    ],
)
def test_model_gradients_match_differences(spark, toy, build):
    """Weights of both layers of walk and metapath models, so the way back goes through every fold."""
    x = toy.features.select("vid", V.scale(F.col("x"), 0.3).alias("x"))
    labels = toy.vertices.select("vid", (F.col("vid") % 2).cast("long").alias("label"))
    model = L.GraphModel(build())
    rng = np.random.default_rng(4)
    ws = [rng.uniform(0.05, 0.6, (p.in_width, p.d_out)) for p in model.layers]  # positive, so no unit is off
    runs = T.run_forward(model, toy, x, ws, 0, T._Clock())
    n = labels.count()
    one_hot = F.transform(F.sequence(F.lit(0), F.lit(1)), lambda i: F.when(i == F.col("label"), 1.0).otherwise(0.0))
    delta = runs[-1].out.join(labels, "vid").select("vid", V.scale(V.sub(V.softmax(F.col("x")), one_hot), 1.0 / n).alias("x"))
    grads = T.backward(runs, ws, delta)
    for k, i, j in ((0, 0, 0), (0, 2, 1), (1, 1, 0)):
        up, down = ([w.copy() for w in ws] for _ in range(2))
        up[k][i, j] += 1e-5
        down[k][i, j] -= 1e-5
        want = (_loss(model, toy, x, labels, up) - _loss(model, toy, x, labels, down)) / 2e-5
        assert abs(grads[k][i, j] - want) < 1e-5 + 1e-3 * abs(want)


def test_minibatches_read_their_closure_and_give_the_same_vectors(spark, toy):
    x = toy.features
    model = L.GraphModel([L.metapath(3, 3, PATTERNS), L.walk_importance(3, 2, walks=3, hops=2, top_k=3)])
    ws = [np.array(V.weights(k + 1, p.in_width, p.d_out)) for k, p in enumerate(model.layers)]
    whole = vectors(T.run_forward(model, toy, x, ws, 0, T._Clock())[-1].out)
    for vid in (1, 7):
        roots = toy.vertices.where(F.col("vid") == vid).select("vid")
        runs = T.run_forward(model, toy, x, ws, 0, T._Clock(), roots)
        part = vectors(runs[-1].out)
        assert set(part) == {vid}
        np.testing.assert_allclose(part[vid], whole[vid], atol=1e-9)
        assert runs[0].own.count() <= 9 and runs[1].own.count() < 9
    labels = toy.vertices.select("vid", (F.col("vtype") % 2).cast("long").alias("label"))
    history = T.train(toy, x, labels, [3, 4, 2], epochs=1, lr=0.1, batches=3).history
    assert [h["step"] for h in history] == [0, 1, 2] and all(h["read"] <= 9 for h in history)


def test_training_lowers_the_loss(spark, toy):
    labels = toy.vertices.select("vid", (F.col("vtype") % 2).cast("long").alias("label"))
    history = T.train(toy, toy.features, labels, [3, 4, 2], epochs=4, lr=0.1).history
    assert history[-1]["loss"] < history[0]["loss"]


def test_fused_plan_has_partial_sums_and_no_stored_messages(spark, toy):
    plan = X.fold_hierarchy(S.select_direct(toy), toy.features, (Fo.SUM,), 3, "scatter_fused")._jdf.queryExecution().executedPlan().toString()
    assert "partial_sum" in plan and "InMemory" not in plan
    hybrid = X.fold_hierarchy(S.select_direct(toy), toy.features, (Fo.SUM,), 3, "hybrid")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == hybrid.count("Exchange")


def test_dense_blocks_equal_expressions(spark, toy):
    from hopfold.operators.update import dense, dense_blocks

    w = V.weights(1, 3, 2)
    a, b = vectors(dense(toy.features, w, "tanh")), vectors(dense_blocks(toy.features, w, "tanh"))
    for v in a:
        np.testing.assert_allclose(a[v], b[v], atol=1e-12)
