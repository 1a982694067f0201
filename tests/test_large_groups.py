"""What must not grow with the records of a root: rows carried along, tables kept, exchanges of records."""

import contextlib
import re
from dataclasses import replace

import pytest
from conftest import SMALL
from pyspark.sql import functions as F
from test_queries import plain

import hopfold.queries as Q
from hopfold import graph as G
from hopfold.operators import balance as B
from hopfold.operators import baselines as Bl
from hopfold.operators import hierarchy as H
from hopfold.operators import select as S
from hopfold.operators import strategies as X


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_unpack_carries_no_packed_row_along(spark):
    rows = spark.range(600).select((F.col("id") % 3).alias("root"), (F.col("id") % 2).cast("int").alias("type_rank"), F.array("id", F.col("id") + 1, F.col("id") + 2).alias("leaves"))
    h = H.DependencyHierarchy(rows, H.SchemaTree(((0, 1, 0), (1, 0, 1))), leaves_per_record=3)
    back = H.unpack(H.pack_compact(h), h.tree).records
    assert re.search(r"Generate explode\(.*\), \[root#\d+L\]", _plan(back))  # before: with all leaves of the root
    key = lambda r: (r["root"], r["type_rank"], tuple(r["leaves"]))
    assert sorted(map(key, back.collect())) == sorted(map(key, rows.collect()))


@pytest.mark.parametrize("name", ["exec_hybrid", "exec_deep_tree", "exec_deep_equiv", "exec_levelwise", "exec_scatter_fused", "exec_scatter_only", "base_expanded_meta"])
def test_records_are_folded_or_written_in_blocks_and_equal_sql(spark, duck, monkeypatch, name):
    """Before, every record's leaves and vector were sent or written at once, for all roots together."""
    sizes, write = [], X.kept_for_now

    @contextlib.contextmanager
    def watched(df, name):
        with write(df, name) as t:
            if name in ("messages", "instances"):
                sizes.append(t.count())
            yield t

    monkeypatch.setattr(X, "kept_for_now", watched)
    monkeypatch.setattr(X, "MESSAGES_AT_ONCE", 4000)
    monkeypatch.setattr(X, "messages", None)
    monkeypatch.setattr(X, "instance_vectors", None)
    got = sorted(map(tuple, Q.QUERIES[name](spark, SMALL).collect()))
    assert got == [tuple(plain(v) for v in r) for r in sorted(duck.execute(Q.ORACLES[name]).fetchall())]
    if name in ("exec_scatter_only", "exec_deep_equiv", "base_expanded_meta"):
        n = duck.execute(Q.ORACLES["m_messages_metapath"]).fetchone()[0] // 3
        assert len(sizes) >= 4 and max(sizes) < 12000
        assert name == "exec_deep_equiv" or sum(sizes) == 2 * n
    else:
        assert not sizes


@pytest.fixture(scope="module")
def made(spark):
    """Metapaths of the shop graph, and the same with nothing but their records."""
    h = S.select_metapaths(G.shop_thin(spark, SMALL))
    return h, replace(h, paths=None)


def _rows(df):
    return sorted(map(repr, df.collect()))


def test_records_are_numbered_without_being_sorted(made):
    h, plain_h = made
    assert "leaves ASC" not in re.sub(r"#\d+L?", "", _plan(h.level(3)))
    for gap in (3, 2, 1):
        assert _rows(h.level(gap)) == _rows(plain_h.level(gap))
    assert _rows(h.level_sizes()) == _rows(plain_h.level_sizes())


def test_counts_and_packing_read_no_records(made, monkeypatch):
    h, plain_h = made
    edges_only = replace(h, records=None)
    assert _rows(B.cost_metrics(edges_only, 4)) == _rows(B.cost_metrics(plain_h, 4))
    assert _rows(edges_only.level_sizes()) == _rows(plain_h.level_sizes())
    want = _rows(H.pack_compact(plain_h))
    assert _rows(H.pack_compact(edges_only)) == want
    monkeypatch.setattr(H, "BROADCAST_ENDS", 0)
    assert _rows(H.pack_compact(edges_only)) == want


def test_walks_by_stages_keep_each_step(spark):
    steps = Bl.walk_by_stages(G.shop_thin(spark, SMALL), 2, 3)
    assert "Join" not in _plan(steps)  # before: a step was made again for each later one
    assert _rows(steps) == _rows(S.walk_traces(G.shop_thin(spark, SMALL), 2, 3))


def test_minibatches_store_one_subgraph_at_a_time(spark, monkeypatch):
    at, most, write = [0], [], Bl.kept_for_now

    @contextlib.contextmanager
    def watched(df, name):
        with write(df, name) as t:
            at[0] += 1
            most.append(at[0])
            yield t
        at[0] -= 1

    monkeypatch.setattr(Bl, "kept_for_now", watched)
    Q.QUERIES["base_minibatch_forward"](spark, SMALL)
    assert most == [1, 1, 1, 1]


@pytest.mark.parametrize("name,table", [("scatter_add", "lineitem"), ("plan_example", "orders")])
def test_given_tables_are_read(duck, spark, name, table):
    """Before, both queries made their rows up."""
    assert table in Q.ORACLES[name]
    got = Q.QUERIES[name](spark, SMALL)
    assert sorted(got.columns) == sorted(x[0] for x in duck.execute(Q.ORACLES[name]).description)
    assert sorted(map(tuple, got.collect())) == sorted(tuple(plain(v) for v in r) for r in duck.execute(Q.ORACLES[name]).fetchall())


def test_no_query_without_a_table(spark):
    assert not {"classify_model", "m_support"} & set(Q.QUERIES) | {"classify_model", "m_support"} & set(Q.ORACLES)
