"""The user-function surface: plain, pandas, Arrow, grouped, cogrouped and table functions, and SQL functions."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F

from hopfold import graph as G
from hopfold.functions import vector as V
from hopfold.operators.update import dense_blocks
from hopfold.queries import sqltext as Q
from hopfold.sources.tables import table as t

QUERIES: dict = {}
ORACLES: dict = {}
THIN = Q.GRAPHS["shop_thin"]


def _add(name, fn, sql=None):
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


_RELU = "SELECT CAST(vec_id AS BIGINT) AS vid, round(greatest(CAST(embedding[1] AS DOUBLE), 0.0), 6) AS y FROM embeddings"


def _first(s, d):
    return G.embedding_vectors(s, d).select("vid", F.get("x", F.lit(0)).alias("a"))


def _plain(s, d):
    relu = F.udf(lambda v: max(v, 0.0), "double")
    return _first(s, d).select("vid", F.round(relu("a"), 6).alias("y"))


def _pandas(s, d):
    def relu(v: pd.Series) -> pd.Series:
        return v.clip(lower=0.0)

    return _first(s, d).select("vid", F.round(F.pandas_udf(relu, "double")("a"), 6).alias("y"))


def _arrow(s, d):

    def relu(v: pa.Array) -> pa.Array:
        return pc.max_element_wise(v, 0.0)

    return _first(s, d).select("vid", F.round(F.arrow_udf(relu, "double")("a"), 6).alias("y"))


_add("udf_py", _plain, _RELU)
_add("udf_pandas_scalar", _pandas, _RELU)
_add("udf_arrow", _arrow, _RELU)


def _grouped(s, d):
    def sign(v: pd.Series) -> float:
        return float((1 - 2 * (v % 2)).prod())

    return G.nation_trade(s, d).edges.groupBy("dst").agg(F.pandas_udf(sign, "double")("src").alias("sign"))


_add("udaf_pandas_grouped", _grouped, Q.query(Q.NATION, last="SELECT dst, CAST(product(1 - 2 * (src % 2)) AS DOUBLE) AS sign FROM e_ GROUP BY 1"))
_EMB = "m_ AS (SELECT CAST(vec_id AS BIGINT) AS vid, d AS dim, CAST(embedding[d + 1] AS DOUBLE) AS val FROM embeddings, range(64) t(d))"
_add("map_in_arrow", lambda s, d: V.long_form(dense_blocks(G.embedding_vectors(s, d), V.weights(1, 64, 4), "tanh")), Q.query(_EMB, Q.dense("y_", "m_", 4, 1, "tanh"), last=Q.out("y_")))


def _recurrent(s, d):
    def fold(pdf):
        state = 0.0
        for v in pdf.sort_values("src")["src"]:
            state = 0.5 * state + float(v)
        return pdf.head(1)[["dst"]].assign(y=round(state + 1e-7, 4))

    return G.nation_trade(s, d).edges.select("src", "dst").groupBy("dst").applyInPandas(fold, "dst long, y double")


_add("apply_in_pandas", _recurrent, Q.query(Q.NATION, last="SELECT dst, round(sum(src * pow(0.5, k)) + 1e-7, 4) AS y FROM (SELECT dst, src, row_number() OVER (PARTITION BY dst ORDER BY src DESC) - 1 AS k FROM e_) GROUP BY 1"))


def _cogrouped(s, d):
    g = G.nation_trade(s, d)

    def meet(records, features):
        own = float(features["v"].iloc[0]) if len(features) else 0.0
        return records.head(1)[["vid"]].assign(y=own + float(len(records)))

    r = g.edges.select(F.col("dst").alias("vid"), "src").groupBy("vid")
    x = g.features.select("vid", F.get("x", F.lit(0)).alias("v")).groupBy("vid")
    return r.cogroup(x).applyInPandas(meet, "vid long, y double")


_add("cogroup_in_pandas", _cogrouped, Q.query(Q.NATION, last="SELECT dst AS vid, count(*) + any_value(val) AS y FROM e_ JOIN x_ ON vid = dst AND dim = 0 GROUP BY 1"))


def _walk_udtf(s, d):
    """Walk traces over the trade graph: the function gets the neighbour lists of all 25 nations with each root."""
    import hashlib

    @F.udtf(returnType="walk: bigint, step: bigint, vid: bigint")
    class Walk:
        def eval(self, root: int, walks: int, hops: int, near: dict):
            for w in range(walks):
                at = root
                yield w, 0, at
                for h in range(1, hops + 1):
                    if not near.get(at):
                        break
                    at = near[at][int(hashlib.md5(f"{root}|{w}|{h}|0|42".encode()).hexdigest()[:8], 16) % len(near[at])]
                    yield w, h, at

    s.udtf.register("hf_walk", Walk)
    g = G.nation_trade(s, d)
    lists = g.edges.select("src", "dst").distinct().groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("near"))
    one = lists.agg(F.map_from_entries(F.collect_list(F.struct("src", "near"))).alias("near"))  # one row of a few hundred numbers
    g.vertices.select(F.col("vid").alias("root")).crossJoin(F.broadcast(one)).createOrReplaceTempView("hf_roots")
    return s.sql("SELECT root, walk, step, vid FROM hf_roots, LATERAL hf_walk(root, 2, 3, near)")


_add("udtf_walk", _walk_udtf, Q.query(Q.NATION, Q.walks(2, 3), last=" UNION ALL ".join(f"SELECT root, walk, CAST({h} AS BIGINT) AS step, vid FROM s{h}_" for h in range(4))))


def _pairs_udtf(s, d):
    @F.arrow_udtf(returnType="dst bigint, src bigint")
    class Pairs:
        def eval(self, batch: pa.RecordBatch):
            out = [(a, b) for a, bs in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for b in bs or ()]
            yield pa.table({"dst": pa.array([a for a, _ in out], pa.int64()), "src": pa.array([b for _, b in out], pa.int64())})

    s.udtf.register("hf_pairs", Pairs)
    G.nation_trade(s, d).edges.groupBy("dst").agg(F.collect_list("src").alias("leaves")).createOrReplaceTempView("hf_lists")
    return s.sql("SELECT dst, src FROM hf_pairs(TABLE(hf_lists))")


_add("udtf_arrow", _pairs_udtf, Q.query(Q.NATION, last="SELECT dst, src FROM e_"))


def _sql_udf(s, d):
    s.sql("CREATE OR REPLACE TEMPORARY FUNCTION hf_draw(a BIGINT, seed INT) RETURNS BIGINT RETURN cast(conv(substr(md5(cast(concat_ws('|', cast(a as string), cast(seed as string)) as binary)), 1, 8), 16, 10) as bigint)")
    t(s, d, "customer").createOrReplaceTempView("hf_customer")
    return s.sql("SELECT c_custkey, hf_draw(c_custkey, 5) AS r FROM hf_customer")


_add("sql_udf", _sql_udf, "SELECT c_custkey, CAST('0x' || substr(md5(concat_ws('|', c_custkey, 5)), 1, 8) AS BIGINT) AS r FROM customer")


def _register(s, d):
    g = G.shop_thin(s, d)
    register_graph(s, g, "hf_shop")
    return s.sql("SELECT e.dst AS vid, sum(f.x[1]) AS v FROM hf_shop_edges e JOIN hf_shop_features f ON f.vid = e.src GROUP BY e.dst")


def register_graph(spark, g: G.PropertyGraph, name: str) -> None:
    """Vertices, edges and features of a graph as views for SQL text."""
    g.vertices.createOrReplaceTempView(f"{name}_vertices")
    g.edges.createOrReplaceTempView(f"{name}_edges")
    g.features.createOrReplaceTempView(f"{name}_features")


_add("register_sql", _register, Q.query(THIN, last="SELECT dst AS vid, sum(val) AS v FROM e_ JOIN x_ ON vid = src AND dim = 1 GROUP BY 1"))
