"""A spread of registered queries against their SQL at the smallest scale."""

import decimal

import pytest
from conftest import SMALL

import hopfold.queries as Q

PICKED = [
    "sel_direct", "sel_walk_top", "sel_metapath", "sel_sampled", "sel_rings", "hier_pack", "hier_ranks", "fold_sum", "fold_softmax_dim", "exec_hybrid", "exec_deep_tree",
    "plan_factorised", "upd_concat", "gcn_forward2", "walk_layer", "metapath_layer", "ring_layer", "cost_static", "msg_counts", "base_spmm", "base_minibatch", "m_hier_mem",
    "jn_range", "jn_asof", "agg_rollup", "win_share", "set_except_all", "vec_cosine", "udtf_walk", "st_tumbling_degree",
]


def plain(v):
    if isinstance(v, decimal.Decimal):
        return float(v)
    return round(v, 4) + 0.0 if isinstance(v, float) else v


def test_every_oracle_has_its_query():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(Q.QUERIES) > 200


@pytest.mark.parametrize("name", PICKED)
def test_query_equals_sql(spark, duck, name):
    df = Q.QUERIES[name](spark, SMALL)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    r = duck.execute(Q.ORACLES[name])
    names = [x[0] for x in r.description]
    assert sorted(names) == cols
    want = sorted((tuple(plain(row[names.index(c)]) for c in cols) for row in r.fetchall()), key=repr)
    assert got == want


def test_entry_gives_rows(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).limit(1).count() == 1
