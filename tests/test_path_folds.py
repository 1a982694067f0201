"""Folds of paths at their middles: the same vectors as by record, and no record is made for them."""

import math
from collections import defaultdict
from dataclasses import replace

import pytest

from hopfold import graph as G
from hopfold.operators import folds as Fo
from hopfold.operators import hierarchy as H
from hopfold.operators import path_folds as P
from hopfold.operators import select as S
from hopfold.operators import strategies as X

PAIRS = [(0, 1), (0, 5), (4, 1), (4, 5), (8, 1), (12, 5), (12, 9), (0, 2), (4, 2), (8, 2), (12, 6), (1, 2), (5, 2), (9, 6)]
FOLD = {"sum": sum, "mean": lambda v: sum(v) / len(v), "max": max, "min": min, "softmax": lambda v: (lambda e: sum(x * w for x, w in zip(v, e, strict=True)) / sum(e))([math.exp(x - max(v)) for x in v])}
#: Small values with ties, one end that outweighs all others, and values whose exponentials no double holds.
VECTORS = {"near": lambda v: (float(v % 3), 60.0 * (v == 4)), "far": lambda v: (5000.0 * (v % 5), -9000.0 + 4000.0 * (v == 4))}


def _shop(spark, values):
    ids = sorted({v for p in PAIRS for v in p})
    edges = [(a, b, G.etype(a % 4, b % 4), 1.0) for p in PAIRS for a, b in (p, p[::-1])]
    x = spark.createDataFrame([(v, list(values(v))) for v in ids], "vid long, x array<double>")
    return G.PropertyGraph(spark.createDataFrame([(v, v % 4) for v in ids], "vid long, vtype int"), spark.createDataFrame(edges, "src long, dst long, etype int, weight double"), x, 2, distinct_edges=True, both_ways=True)


def _brute(values, deep, middle):
    near, groups = defaultdict(set), defaultdict(list)
    for a, b in PAIRS:
        near[a].add(b)
        near[b].add(a)
    for r in near:
        for rank, p in enumerate(S.SHOP_PATTERNS):
            for m in near[r] if r % 4 == p[0] else ():
                groups[r, rank] += [[FOLD[deep](c) for c in zip(values(r), values(m), values(e), strict=True)] for e in near[m] if m % 4 == p[1] and e % 4 == p[2] and e != r]
    return {k: [FOLD[middle](list(c)) for c in zip(*rows, strict=True)] for k, rows in groups.items() if rows}


@pytest.mark.parametrize("values,deep,middle,at_once,blocks", [("near", "mean", "softmax", 100, 16), ("near", "mean", "softmax", 2, 16), ("far", "mean", "softmax", 2, 16), ("far", "sum", "softmax", 1, 0), ("near", "sum", "max", 2, 16), ("near", "mean", "min", 100, 16), ("far", "mean", "mean", 2, 16), ("near", "sum", "sum", 1, 0)])
def test_ends_are_folded_at_their_middles(spark, monkeypatch, values, deep, middle, at_once, blocks):
    """Before, all records met in a join of links and ends, whose sides carried vectors."""
    monkeypatch.setattr(P, "FOLDS_AT_ONCE", at_once)
    monkeypatch.setattr(P, "MOST_BLOCKS", blocks)
    g = _shop(spark, VECTORS[values])
    h = replace(S.select_metapaths(g), records=None)
    monkeypatch.setattr(H.Paths, "meet", None)
    got = {(r["root"], r["type_rank"]): r["x"] for r in X.streamed_types(h, g.features, Fo.Fold(deep), Fo.Fold(middle), 2).collect()}
    want = _brute(VECTORS[values], deep, middle)
    assert set(got) == set(want)
    for k, x in want.items():
        assert got[k] == pytest.approx(x, rel=1e-9, abs=1e-9), k
