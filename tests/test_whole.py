"""The queries on the whole shop graph lose no order line and no pattern: brute force and SQL at the smallest scale."""

import itertools
from collections import Counter, defaultdict

import pytest
from conftest import SMALL
from test_queries import plain

import hopfold.queries as Q
from hopfold.queries import whole as W

PICKED = ["sel_direct_whole", "sel_walk_top_whole", "hier_size_whole", "exec_hybrid_whole", "walk_layer_whole", "metapath_layer_whole", "cost_static_whole", "base_minibatch_whole", "m_hier_mem_whole", "m_nbr_size_whole"]


@pytest.fixture(scope="module")
def instances(duck):
    """(root, rank, middle, end) of all six patterns over all order lines, in plain Python."""
    lines = duck.execute("SELECT o_custkey * 4, l_partkey * 4 + 1, l_suppkey * 4 + 2 FROM lineitem JOIN orders ON l_orderkey = o_orderkey").fetchall()
    near = defaultdict(set)
    for row in lines:
        for a, b in itertools.permutations(row, 2):
            near[a].add(b)
    patterns = [(a, b, a) for a, b in itertools.permutations(range(3), 2)]
    return [(v, rank, m, e) for v in near for rank, (a, b, _) in enumerate(patterns) if v % 4 == a for m in near[v] if m % 4 == b for e in near[m] if e % 4 == a and e != v]


def test_whole_instances_equal_brute_force(spark, instances):
    want = Counter((v, rank) for v, rank, _, _ in instances)
    mids = Counter()
    for v, rank, m, _ in instances:
        mids[v, rank] += m
    got = Q.QUERIES["sel_metapath_whole"](spark, SMALL).collect()
    assert {(r["root"], r["type_rank"]): (r["n"], r["sum_mid"]) for r in got} == {k: (n, mids[k]) for k, n in want.items()}


def test_whole_hierarchy_has_all_patterns(spark, instances):
    got = {r["gap"]: (r["links"], r["dsts"]) for r in Q.QUERIES["hier_build_whole"](spark, SMALL).collect()}
    n, pairs, roots = len(instances), len({(v, rank) for v, rank, _, _ in instances}), len({v for v, _, _, _ in instances})
    assert got == {3: (3 * n, n), 2: (n, pairs), 1: (pairs, roots)}


@pytest.mark.parametrize("name", PICKED)
def test_whole_query_equals_sql(spark, duck, name):
    df = Q.QUERIES[name](spark, SMALL)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    r = duck.execute(W.SMALL_ORACLES[name])
    names = [x[0] for x in r.description]
    assert sorted(names) == cols
    assert got == sorted((tuple(plain(row[names.index(c)]) for c in cols) for row in r.fetchall()), key=repr)


def test_thin_queries_are_still_thin(spark):
    thin, whole = (Q.QUERIES[n](spark, SMALL).count() for n in ("sel_direct", "sel_direct_whole"))
    assert thin < whole
