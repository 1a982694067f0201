"""The small graph and the balancing example, against their stated facts."""

from pyspark.sql import functions as F

from hopfold import graph as G
from hopfold.operators import balance as B
from hopfold.operators import hierarchy as H
from hopfold.operators import select as S
from hopfold.queries.distribution import toy_balancer

IDS = {n: k for k, n in enumerate("ABCDEFGHI")}
P1, P2 = (0, 1, 3), (0, 2, 1)


def test_direct_neighbours(spark):
    h = S.select_direct(G.toy(spark))
    got = {r["leaves"][0] for r in h.records.where(f"root = {IDS['A']}").collect()}
    assert got == {IDS[n] for n in "DEFH"}


def test_instances_offsets_and_costs(spark):
    g = G.toy(spark)
    h = S.select_metapaths(g, (P1, P2))
    rows = h.records.collect()
    of = lambda n: sorted((r["type_rank"], tuple(r["leaves"])) for r in rows if r["root"] == IDS[n])
    assert of("A") == sorted([(0, (0, 3, 2)), *[(1, (0, IDS[m], IDS[e])) for m, e in ("FD", "FE", "HD", "HE")]])
    assert len(of("B")) == 1 and len(of("I")) == 1 and len(of("G")) == 4
    packed = {r["root"]: r for r in H.pack_compact(h).collect()}
    assert packed[0]["type_offsets"] == [0, 1, 5] and packed[0]["leaf_offsets"] == [0, 3, 6, 9, 12, 15]
    back = H.unpack(H.pack_compact(h), h.tree).records
    assert back.exceptAll(h.records.select("root", "type_rank", "leaves")).isEmpty()
    metrics = B.cost_metrics(h, 20)
    assert metrics.where("root = 0").first()["m"] == [60, 60]
    costs = {r["root"]: r["cost"] for r in B.static_cost(metrics).collect()}
    assert (costs[0], costs[1], costs[6], costs[8]) == (300, 60, 240, 60)
    parts = spark.createDataFrame([(k, 0 if n in "BCDE" else 1) for n, k in IDS.items()], "vid long, part long")
    per = {r["part"]: r["cost"] for r in B.balance_factor(B.static_cost(metrics), parts).collect()}
    assert per == {0: 60, 1: 600}


def test_balancer_prefers_the_move_that_cuts_nothing(spark):
    induced, costs, parts = toy_balancer(spark)
    after, plans = B.rebalance(induced, parts, costs, plans=5)
    assert {r["vid"]: r["part"] for r in after.collect()} == {k: 0 if n in "ABCDE" else 1 for n, k in IDS.items()}  # A moved, nothing else
    assert len(plans) == 5 and {(p.cut, p.moved) for p in plans} <= {(3, 1), (8, 2)}
    total = {r["part"]: r["cost"] for r in B.balance_factor(costs, after).collect()}
    assert total == {0: 360, 1: 300}
    moved_a = B.cut_edges(induced, B.apply_moves(parts, [(0, 1, 0)])).first()["cut"]
    moved_ig = B.cut_edges(induced, B.apply_moves(parts, [(8, 1, 0), (6, 1, 0)])).first()["cut"]
    assert (moved_a, moved_ig) == (3, 8)


def test_scatter_demo(spark):
    from hopfold.operators.strategies import scatter_reduce

    rows = spark.createDataFrame([([4, 1, 3, 5, 2], [0, 1, 0, 2, 1])], "v array<long>, i array<int>")
    assert {r["slot"]: r["val"] for r in scatter_reduce(rows, "v", "i").collect()} == {0: 7, 1: 3, 2: 5}


def test_reshape_demo(spark):
    from hopfold.operators.folds import dense_gap

    x = spark.createDataFrame([(0, [1.0, 2.0, 3.0, 4.0])], "vid long, x array<double>")
    assert x.select(dense_gap(F.col("x"), 2, 2)).first()[0] == [4.0, 6.0]
