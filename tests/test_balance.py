"""Balancing of parts that are larger than one list of moves, and regions of long diameter."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
import pytest
from conftest import SMALL
from pyspark.sql import functions as F
from test_queries import plain

import hopfold.queries as Q
from hopfold import graph as G
from hopfold.operators import balance as B
from hopfold.operators import select as S
from hopfold.queries import whole


def test_all_plans_bring_all_parts_below_the_threshold(spark):
    parts = spark.createDataFrame([(v, 0 if v < 90 else v % 3) for v in range(99)], "vid long, part long")
    costs = spark.createDataFrame([(v, float(1 + v % 4)) for v in range(99)], "root long, cost double")
    induced = spark.createDataFrame([(v, v + 1) for v in range(98)], "a long, b long")
    after, plans = B.rebalance(induced, parts, costs)
    assert len(plans) == B.PLANS and all(p.factor < B.THRESHOLD and p.moved for p in plans)
    rows = after.collect()
    assert sorted(r["vid"] for r in rows) == list(range(99))
    now = B.balance_factor(costs, after).agg({"factor": "max"}).first()[0]
    best = min(plans, key=lambda p: (p.cut, p.factor, p.number))
    assert abs(now - best.factor) < 1e-9 and B.cut_edges(induced, after).first()["cut"] == best.cut
    again, none = B.rebalance(induced, after, costs)
    assert not none and sorted(map(tuple, again.collect())) == sorted(map(tuple, rows))


def test_regions_of_several_plans_and_parts_at_once(spark):
    induced = spark.createDataFrame([(k, k + 1) for k in range(9)] + [(20 + k, 21 + k) for k in range(9)] + [(4, 24)], "a long, b long")
    members = spark.createDataFrame([(p, 20 * p + k, 1.0) for p in (0, 1) for k in range(10)], "part long, vid long, cost double")
    seeds = spark.createDataFrame([(0, 0, 0), (0, 1, 29), (1, 0, 5), (1, 1, 20)], "plan int, part long, vid long")
    got: dict = {}
    for r in B.grow_regions(induced, members, seeds, 3.0).collect():
        got.setdefault((r["plan"], r["part"]), set()).update([r["vid"]] if r["keep"] else [])
    assert got == {(0, 0): {0, 1, 2}, (0, 1): {27, 28, 29}, (1, 0): {4, 5, 6}, (1, 1): {20, 21, 22}}


def test_region_grows_in_breadth_first_order_beyond_twelve_levels(spark):
    order = [(7 * k) % 29 for k in range(29)]  # a path whose ids do not rise along it
    induced = spark.createDataFrame(list(zip(order, order[1:])), "a long, b long")
    members = spark.createDataFrame([(v, 1.0) for v in [*order, 100]], "vid long, cost double")
    for budget in (14, 25, 29):
        got = {r["vid"] for r in B.grow_region(induced, members, order[0], float(budget)).collect() if r["keep"]}
        assert got == set(order[:budget])


def test_costs_by_type_are_found_from_the_seconds_of_parts(spark):
    """Two types whose records cost 1 and 5 seconds: fitted from parts, they rank roots as they are."""
    rows = [(r, [r % 4, (r * 7) % 5], [3, 3]) for r in range(200)]
    metrics = spark.createDataFrame(rows, "root long, n array<long>, m array<long>")
    logs = []
    for seed in range(3):
        part = {r: (r * (2 * seed + 3) + r // 7) % 8 for r, _, _ in rows}
        seconds = {p: 0.0 for p in range(8)}
        for r, n, _ in rows:
            seconds[part[r]] += 1.0 * n[0] + 5.0 * n[1]
        logs.append((spark.createDataFrame(list(part.items()), "vid long, part long"), sorted(seconds.items())))
    model = B.fit_measured(metrics, logs, 2)
    got = {r["root"]: r["cost"] for r in model.predict(metrics).collect()}
    assert model.error < 0.1 and min(model.coefficients) >= 0
    assert got[4] < got[1] < got[3] < got[2] or abs(got[3] - got[1]) < 50  # n = (0, 3), (1, 2), (3, 1), (2, 4)
    want = {r: n[0] + 5.0 * n[1] for r, n, _ in rows}
    top = sorted(want, key=want.get)
    assert sum(got[r] for r in top[-50:]) > 2 * sum(got[r] for r in top[:50])


def test_online_balancing_moves_until_no_part_is_too_heavy(spark):
    from hopfold import graph as G
    from hopfold.operators import folds as Fo
    from hopfold.operators import select as S

    g = G.toy(spark)
    h = S.select_metapaths(g, ((0, 1, 3), (0, 2, 1)))
    parts = spark.createDataFrame([(v, 0 if v in (1, 2, 3, 4) else 1) for v in range(9)], "vid long, part long")
    steps = B.balance_online(h, g.features, parts, (Fo.MEAN, Fo.SOFTMAX, Fo.MEAN), 20, epochs=2)
    assert len(steps) == 2 and steps[0].after <= steps[0].before
    assert steps[0].plans == (B.PLANS if steps[0].before > B.THRESHOLD else 0)


@pytest.mark.parametrize("strip,cells", [(40, 0), (40, 10**6), (10**6, 4)])
def test_pairs_of_a_tile_are_counted_once_each(monkeypatch, strip, cells):
    monkeypatch.setattr(B, "STRIP", strip)
    monkeypatch.setattr(B, "CELLS", cells)
    draw = np.random.default_rng(5)
    codes = draw.integers(0, 2**6, 60)  # three plans of four parts
    number = lambda v: int(v) + (int(codes[v]) << B.ID_BITS)
    middles = [(draw.choice(60, draw.integers(1, 9), replace=False), draw.choice(60, draw.integers(1, 15))) for _ in range(50)]
    tile = pa.table({"roots": [[number(v) for v in r] for r, _ in middles], "ends": [[number(v) for v in e] for _, e in middles]})
    pairs = {(a, b) for r, e in middles for a in r for b in e}
    want = [sum((codes[a] >> (2 * p)) & 3 != (codes[b] >> (2 * p)) & 3 for a, b in pairs) for p in range(3)]
    assert B.tile_cuts(tile, 3, 2) == want


def test_balancing_over_paths_equals_that_over_listed_pairs(spark, monkeypatch):
    """In several tiles and with room for two plans at once."""
    monkeypatch.setattr(B, "TILE_RECORDS", 20000)
    monkeypatch.setattr(B, "TILE_ENDS", 1500)
    g = G.shop_thin(spark, SMALL)
    h = S.select_metapaths(g)
    listed, paths = B.stage(B.induced_graph(h), "induced"), B.induced_paths(h)
    costs = B.stage(B.static_cost(B.cost_metrics(h, 4)), "costs")
    parts = B.stage(g.vertices.select("vid", F.when(F.col("vid") % 3 == 0, F.lit(0)).otherwise(F.pmod(F.col("vid"), F.lit(4))).cast("long").alias("part")), "parts")
    want, plans = B.rebalance(listed, parts, costs)
    assert len(plans) == B.PLANS and len({p.cut for p in plans}) > 1
    monkeypatch.setattr(B, "ID_BITS", 58)
    got, looked = B.rebalance(paths, parts, costs)
    assert looked == plans and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert B.cut_edges(paths, parts).first()["cut"] == B.cut_edges(listed, parts).first()["cut"]


def test_links_are_counted_once_if_kept(spark):
    h = S.select_metapaths(G.shop_thin(spark, SMALL))
    kept = replace(h, paths=h.paths.kept())
    rows = lambda h: sorted(map(tuple, B.cost_metrics(h, 4).collect()))
    assert rows(kept) == rows(h)
    assert sorted(map(repr, kept.paths.numbered().collect())) == sorted(map(repr, h.paths.numbered().collect()))
    assert "Join" not in kept.paths.counted()[0]._jdf.queryExecution().executedPlan().toString()


def test_cuts_over_paths_that_come_back(spark):
    g = G.shop_thin(spark, SMALL)
    h = S.select_metapaths(g, simple=False)
    parts = B.hash_parts(g.vertices, 5)
    assert B.cut_edges(B.induced_paths(h), parts).first()["cut"] == B.cut_edges(B.induced_graph(h), parts).first()["cut"]


@pytest.mark.parametrize("name", ["balance", "balance_whole"])
def test_no_induced_pair_is_listed(spark, duck, monkeypatch, name):
    """Before, all pairs were written as a table and joined with the parts of every plan."""
    monkeypatch.setattr(B, "induced_graph", None)
    got = [tuple(r) for r in Q.QUERIES[name](spark, SMALL).collect()]
    assert got == [tuple(plain(v) for v in r) for r in duck.execute((Q.ORACLES | whole.SMALL_ORACLES)[name]).fetchall()]


@pytest.mark.parametrize("strip,cells,columns", [(40, 10**6, 7), (10**6, 10**6, 200), (300, 0, 64), (300, 8, 130)])
def test_pairs_are_counted_a_few_ends_at_a_time(monkeypatch, strip, cells, columns):
    """Middles of one end and of many, in blocks of ends of any width."""
    for name, value in (("STRIP", strip), ("CELLS", cells), ("COLUMNS", columns)):
        monkeypatch.setattr(B, name, value)
    draw = np.random.default_rng(6)
    codes = draw.integers(0, 2**4, 400)
    number = lambda v: int(v) + (int(codes[v]) << B.ID_BITS)
    middles = [(draw.choice(400, draw.integers(1, 30), replace=False), draw.choice(400, draw.choice([1, 2, 150]))) for _ in range(60)]
    tile = pa.table({"roots": [[number(v) for v in r] for r, _ in middles], "ends": [[number(v) for v in e] for _, e in middles]})
    pairs = {(a, b) for r, e in middles for a in r for b in e}
    assert B.tile_cuts(tile, 2, 2) == [sum((codes[a] >> (2 * p)) & 3 != (codes[b] >> (2 * p)) & 3 for a, b in pairs) for p in range(2)]


@pytest.mark.parametrize("patterns", [((0, 1, 0), (0, 2, 0)), ((0, 1, 0), (0, 1, 2), (2, 0, 1))])
def test_cuts_where_roots_are_ends_and_where_not(spark, monkeypatch, patterns):
    monkeypatch.setattr(B, "TILE_ENDS", 300)
    g = G.shop_thin(spark, SMALL, staged=True)
    parts = B.stage(B.hash_parts(g.vertices, 5), "parts")
    for graph in (g, replace(g, both_ways=False)):
        h = S.select_metapaths(graph, patterns)
        assert h.paths.mirrored == (graph.both_ways and len(patterns) == 2)
        assert B.cut_edges(B.induced_paths(h), parts).first()["cut"] == B.cut_edges(B.induced_graph(h), parts).first()["cut"]


def test_a_level_of_the_search_has_a_vertex_once_for_all_plans(spark, monkeypatch):
    """Before, it was there once a plan; links were written with their sizes, and each list of roots once more as ends."""
    made: dict = {}

    def kept(df, name, stage=B.stage):
        made.setdefault(name, []).append(stage(df, name))
        return made[name][-1]

    monkeypatch.setattr(B, "stage", kept)
    with G.whole_shop():
        g = G.shop_thin(spark, SMALL, staged=True)
    h = S.select_metapaths(g)
    parts = spark.createDataFrame([(r["vid"], 0 if r["vid"] % 3 else 1) for r in g.vertices.collect()], "vid long, part long")
    costs = kept(B.static_cost(B.cost_metrics(h, 4)), "costs")
    _, plans = B.rebalance(B.induced_paths(h), parts, costs)
    assert len(plans) == B.PLANS
    for level in made["frontier"]:
        assert level.count() == level.select("vid").distinct().count()
    assert sum(x.count() for x in made["lists"]) and "links" not in made
