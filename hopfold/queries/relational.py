"""The relational operators, scalar functions, sources and user functions that the methods need, on the given tables."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hopfold import graph as G
from hopfold.functions import vector as V
from hopfold.functions.rng import draw
from hopfold.queries import sqltext as Q
from hopfold.sources import tables as Tb
from hopfold.sources.tables import table as t

QUERIES: dict = {}
ORACLES: dict = {}
THIN = Q.GRAPHS["shop_thin"]
#: Rows of a side that may be broadcast; counted before.
BROADCAST_ROWS = 1_000_000
#: Items compared with all texts at once.
ITEM_BLOCK = 1000


def _add(name, fn, sql=None):
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


def md5n(*parts: str) -> str:
    return "CAST('0x' || substr(md5(concat_ws('|', " + ", ".join(parts) + ")), 1, 8) AS BIGINT)"


L = lambda c: F.col(c).cast("long")

# ------------------------------------------------------------------ sources and sinks

_SCAN = {
    "region": ("r_regionkey", "r_name"), "nation": ("n_nationkey", "n_name"), "customer": ("c_custkey", "c_mktsegment"), "supplier": ("s_suppkey", "s_name"), "part": ("p_partkey", "p_brand"),
    "orders": ("o_orderkey", "o_orderpriority"), "lineitem": ("l_orderkey", "l_returnflag"), "events": ("event_id", "event_type"), "documents": ("doc_id", "lang"), "embeddings": ("vec_id", "label"),
    "pages": ("page_id", "url"), "benchmark": ("item_id", "text"), "labels": ("doc_id", "toxic"), "conversations": ("turn", "role"),
}
for name, (key, val) in _SCAN.items():
    _add(f"src_parquet_{name}", (lambda n, k, v: lambda s, d: t(s, d, n).select(L(k).alias("k"), F.col(v).cast("string").alias("v")))(name, key, val), f"SELECT CAST({key} AS BIGINT) AS k, CAST({val} AS VARCHAR) AS v FROM {name}")
for kind in ("csv", "json", "orc"):
    _add(f"src_{kind}_roundtrip", (lambda k: lambda s, d: Tb.round_trip(G.shop_thin(s, d).edges.select("src", "dst", L("etype").alias("et")), k))(kind), Q.query(THIN, last="SELECT src, dst, CAST(et AS BIGINT) AS et FROM e_"))


def _bucketed(s, d):
    g = G.shop_thin(s, d)
    name = f"hopfold_edges_{abs(hash(d)) % 10**8}"
    s.sql(f"DROP TABLE IF EXISTS {name}")
    return Tb.bucketed(g.edges.select("src", "dst"), name, "dst", 8).groupBy("dst").agg(F.count("*").alias("n"))


_add("snk_bucketed", _bucketed, Q.query(THIN, last="SELECT dst, count(*) AS n FROM e_ GROUP BY 1"))
_add("snk_partitioned", lambda s, d: Tb.partitioned_round_trip(G.shop_thin(s, d).edges.select("src", "dst", L("etype").alias("et")), "et").where("et = 1"), Q.query(THIN, last="SELECT src, dst, CAST(et AS BIGINT) AS et FROM e_ WHERE et = 1"))
_add("src_host_pages", lambda s, d: t(s, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")), "SELECT page_id, regexp_extract(url, '^https?://([^/?#:]+)', 1) AS host FROM pages")

# ------------------------------------------------------------------ projections, filters, predicates

_add("prj_vid_encode", lambda s, d: G.shop_vertices(s, d).select("vid", L("vtype").alias("vtype")), f"WITH {Q.SHOP_VERTICES} SELECT vid, CAST(vtype AS BIGINT) AS vtype FROM v_")
_add("prj_features", lambda s, d: G.shop_raw_features(s, d).select("vid", F.posexplode("x").alias("dim", "val")).select("vid", L("dim").alias("dim"), "val"), f"WITH {Q.RAW_FEATURES} SELECT vid, d AS dim, x[d + 1] AS val FROM raw_, range(4) t(d)")
_SEG = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


def _case(s, d):
    c = F.col("c_mktsegment")
    out = F.when(c == _SEG[0], 0)
    for k, v in enumerate(_SEG[1:], 1):
        out = out.when(c == v, k)
    return t(s, d, "customer").select("c_custkey", out.otherwise(9).cast("long").alias("code"))


_add("prj_case_segment", _case, "SELECT c_custkey, CAST(CASE c_mktsegment " + " ".join(f"WHEN '{v}' THEN {k}" for k, v in enumerate(_SEG)) + " ELSE 9 END AS BIGINT) AS code FROM customer")
_add("prj_struct_pack", lambda s, d: t(s, d, "nation").select(F.struct(L("n_nationkey").alias("root"), F.array(L("n_regionkey")).alias("leaves")).alias("r")).select("r.root", F.get("r.leaves", F.lit(0)).alias("leaf")), "SELECT CAST(n_nationkey AS BIGINT) AS root, CAST(n_regionkey AS BIGINT) AS leaf FROM nation")
_add("prj_cast", lambda s, d: t(s, d, "embeddings").select(L("vec_id").alias("id"), F.get("embedding", F.lit(0)).cast("double").cast("decimal(38,6)").cast("double").alias("x0")), "SELECT CAST(vec_id AS BIGINT) AS id, CAST(CAST(CAST(embedding[1] AS DOUBLE) AS DECIMAL(38,6)) AS DOUBLE) AS x0 FROM embeddings")
_add("flt_thin", lambda s, d: t(s, d, "lineitem").where("l_quantity >= 45").select("l_orderkey", L("l_linenumber").alias("line")), "SELECT l_orderkey, CAST(l_linenumber AS BIGINT) AS line FROM lineitem WHERE l_quantity >= 45")
_add("flt_type_pattern", lambda s, d: G.shop_thin(s, d).edges.where(F.col("etype").isin(1, 4)).select("src", "dst"), Q.query(THIN, last="SELECT src, dst FROM e_ WHERE et IN (1, 4)"))
_add("flt_date_snapshot", lambda s, d: t(s, d, "orders").where(F.col("o_orderdate").between(F.lit("1996-01-01").cast("timestamp_ntz"), F.lit("1996-12-31").cast("timestamp_ntz"))).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderdate BETWEEN TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-12-31'")


def _null_safe(s, d):
    seen = t(s, d, "orders").select(F.col("o_custkey").alias("k")).distinct()
    c = t(s, d, "customer").select("c_custkey")
    j = c.join(seen, F.col("c_custkey") == F.col("k"), "left")
    return j.select("c_custkey", F.col("k").eqNullSafe(F.col("c_custkey")).alias("has"), F.coalesce("k", F.lit(-1)).alias("k"))


_add("flt_null_safe", _null_safe, "SELECT c_custkey, k IS NOT DISTINCT FROM c_custkey AS has, coalesce(k, -1) AS k FROM customer LEFT JOIN (SELECT DISTINCT o_custkey AS k FROM orders) ON k = c_custkey")
_add("flt_higher_order", lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.collect_set("l_suppkey").alias("a")).where(F.exists("a", lambda v: v == 7)).select("o_orderkey"), "SELECT DISTINCT l_orderkey AS o_orderkey FROM lineitem JOIN orders ON o_orderkey = l_orderkey WHERE l_suppkey = 7")
_add("flt_like", lambda s, d: t(s, d, "part").where(F.col("p_name").like("%1%") & F.col("p_type").rlike("^[A-Z]")).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_name LIKE '%1%' AND regexp_matches(p_type, '^[A-Z]')")
_add("flt_sample_hash", lambda s, d: t(s, d, "customer").where(draw(F.col("c_custkey"), 1) < 2**32 // 10).select("c_custkey"), f"SELECT c_custkey FROM customer WHERE {md5n('c_custkey', '1')} < {2**32 // 10}")


def _subquery(s, d):
    G.shop_thin(s, d).edges.groupBy("dst").agg(F.count("*").alias("n")).createOrReplaceTempView("hf_deg")
    t(s, d, "customer").select((F.col("c_custkey") * 4).alias("vid")).createOrReplaceTempView("hf_cust")
    return s.sql("SELECT c.vid, EXISTS (SELECT 1 FROM hf_deg d WHERE d.dst = c.vid AND d.n > (SELECT avg(n) FROM hf_deg)) AS busy FROM hf_cust c")


_add("prj_subquery", _subquery, Q.query(THIN, "d_ AS (SELECT dst, count(*) AS n FROM e_ GROUP BY 1)", last="SELECT c_custkey * 4 AS vid, EXISTS (SELECT 1 FROM d_ WHERE dst = c_custkey * 4 AND n > (SELECT avg(n) FROM d_)) AS busy FROM customer"))

# ------------------------------------------------------------------ joins


def _join(hint=None):
    def run(s, d):
        g = G.shop_thin(s, d)
        x = g.features.select(F.col("vid").alias("src"), F.get("x", F.lit(1)).alias("v"))
        x = F.broadcast(x) if hint == "broadcast" else x.hint(hint)
        return g.edges.join(x, "src").groupBy("dst").agg(F.sum("v").alias("v"))

    return run


_JOINED = Q.query(THIN, last="SELECT dst, sum(val) AS v FROM e_ JOIN x_ ON vid = src AND dim = 1 GROUP BY 1")


def _jn_sized(s, d):
    """The side is broadcast if its rows are few enough, counted first; otherwise both sides are shuffled."""
    g = G.shop_thin(s, d)
    small = g.features
    return _join("broadcast" if small.count() <= BROADCAST_ROWS else "merge")(s, d)


_add("jn_broadcast", _jn_sized, _JOINED)
_add("jn_sortmerge", _join("merge"), _JOINED)
_add("jn_shuffle_hash", _join("shuffle_hash"), _JOINED)


def _jn_bucketed(s, d):
    g = G.shop_thin(s, d)
    tag = abs(hash(d)) % 10**8
    for n in ("e", "x"):
        s.sql(f"DROP TABLE IF EXISTS hopfold_j{n}_{tag}")
    e = Tb.bucketed(g.edges.select("src", "dst"), f"hopfold_je_{tag}", "src", 8)
    x = Tb.bucketed(g.features.select(F.col("vid").alias("src"), F.get("x", F.lit(1)).alias("v")), f"hopfold_jx_{tag}", "src", 8)
    return e.join(x.hint("merge"), "src").groupBy("dst").agg(F.sum("v").alias("v"))


_add("jn_bucketed", _jn_bucketed, _JOINED)
_add("jn_self_typed", lambda s, d: (lambda e: e.select(F.col("src").alias("a"), F.col("dst").alias("m")).join(e.select(F.col("src").alias("m"), F.col("dst").alias("b")), "m").groupBy("a").agg(F.count("*").alias("n")))(G.shop_thin(s, d).edges.where("etype in (1, 4)")), Q.query(THIN, last="SELECT p.src AS a, count(*) AS n FROM e_ p JOIN e_ q ON p.dst = q.src WHERE p.et IN (1, 4) AND q.et IN (1, 4) GROUP BY 1"))
_add("jn_cross", lambda s, d: t(s, d, "region").select(L("r_regionkey").alias("a")).crossJoin(t(s, d, "nation").select(L("n_nationkey").alias("b"))), "SELECT CAST(r_regionkey AS BIGINT) AS a, CAST(n_nationkey AS BIGINT) AS b FROM region, nation")
_add("jn_theta", lambda s, d: t(s, d, "nation").select(L("n_nationkey").alias("a"), L("n_regionkey").alias("r")).join(t(s, d, "nation").select(L("n_nationkey").alias("b"), L("n_regionkey").alias("q")), F.expr("r < q and a <> b")).select("a", "b"), "SELECT CAST(x.n_nationkey AS BIGINT) AS a, CAST(y.n_nationkey AS BIGINT) AS b FROM nation x JOIN nation y ON x.n_regionkey < y.n_regionkey AND x.n_nationkey <> y.n_nationkey")
_DEG = lambda s, d: G.shop_thin(s, d).edges.groupBy("dst").agg(F.count("*").alias("n"))
_add("jn_left_outer", lambda s, d: G.shop_vertices(s, d).join(_DEG(s, d), F.col("vid") == F.col("dst"), "left").select("vid", F.coalesce("n", F.lit(0)).alias("n")), Q.query(THIN, last="SELECT vid, count(src) AS n FROM v_ LEFT JOIN e_ ON dst = vid GROUP BY 1"))
_add("jn_full_outer", lambda s, d: G.shop_thin(s, d).edges.where("etype = 1").groupBy(F.col("src").alias("v")).agg(F.count("*").alias("a")).join(G.shop_thin(s, d).edges.where("etype = 2").groupBy(F.col("src").alias("v")).agg(F.count("*").alias("b")), "v", "full").select("v", F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("b", F.lit(0)).alias("b")), Q.query(THIN, last="SELECT src AS v, count(*) FILTER (et = 1) AS a, count(*) FILTER (et = 2) AS b FROM e_ WHERE et IN (1, 2) GROUP BY 1"))
_add("jn_semi", lambda s, d: t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left_semi").select("doc_id"), "SELECT doc_id FROM documents SEMI JOIN labels USING (doc_id)")
_add("jn_anti", lambda s, d: t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left_anti").select("doc_id"), "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)")


def _range_join(s, d):
    """A draw for each nation falls in one interval of running region weights; intervals are joined by a coarse bucket first."""
    w = t(s, d, "region").select(L("r_regionkey").alias("r"), (L("r_regionkey") + 1).alias("w")).withColumn("hi", F.sum("w").over(W.orderBy("r")))
    w = w.select("r", (F.col("hi") - F.col("w")).alias("lo"), "hi").withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / 4), F.floor((F.col("hi") - 1) / 4))))
    n = t(s, d, "nation").select(L("n_nationkey").alias("n")).withColumn("spot", draw(F.col("n"), "range") % 15).withColumn("cell", F.floor(F.col("spot") / 4))
    return n.join(w, "cell").where("spot >= lo and spot < hi").select("n", "r")


_add("jn_range", _range_join, f"SELECT n, r FROM (SELECT CAST(n_nationkey AS BIGINT) AS n, {md5n('n_nationkey', chr(39) + 'range' + chr(39))} % 15 AS spot FROM nation) JOIN (SELECT CAST(r_regionkey AS BIGINT) AS r, sum(r_regionkey + 1) OVER (ORDER BY r_regionkey) AS hi, r_regionkey + 1 AS w FROM region) ON spot >= hi - w AND spot < hi")


def _interval(s, d):
    e = t(s, d, "events").select("event_id", "event_type", F.col("ts").cast("timestamp").alias("ts"), "user_id")
    a = e.select(F.col("event_id").alias("a"), "event_type", F.col("ts").alias("ta"), F.col("user_id").alias("ua"))
    b = e.select(F.col("event_id").alias("b"), "event_type", F.col("ts").alias("tb"), F.col("user_id").alias("ub"))
    return a.join(b, "event_type").where("tb > ta and tb <= ta + interval 10 minutes and ua <> ub").select("a", "b")


_add("jn_interval", _interval, "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.event_type = y.event_type AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 10 MINUTE AND x.user_id <> y.user_id")


def _asof(s, d):
    """For each event the latest earlier click of its user: both kinds in one ordered run, the last click carried on."""
    e = t(s, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "event_type")
    w = W.partitionBy("user_id").orderBy("ts").rangeBetween(W.unboundedPreceding, W.currentRow)
    click = F.when(F.col("event_type") == "click", F.struct("ts", "event_id"))
    return e.select("event_id", F.max(click).over(w)["event_id"].alias("click"))


_add("jn_asof", _asof, "SELECT e.event_id, arg_max(c.event_id, (c.ts, c.event_id)) AS click FROM events e LEFT JOIN events c ON c.user_id = e.user_id AND c.ts <= e.ts AND c.event_type = 'click' GROUP BY 1")


def _views(s, d):
    g = G.shop_thin(s, d)
    g.edges.createOrReplaceTempView("hf_le")
    g.vertices.createOrReplaceTempView("hf_lv")
    return g


def _lateral(s, d):
    _views(s, d)
    return s.sql("SELECT v.vid AS root, x.n, x.best FROM hf_lv v, LATERAL (SELECT count(*) AS n, max(src) AS best FROM hf_le e WHERE e.dst = v.vid AND e.src > v.vid) x")


_add("jn_lateral", _lateral, Q.query(THIN, last="SELECT vid AS root, count(src) AS n, max(src) AS best FROM v_ LEFT JOIN e_ ON dst = vid AND src > vid GROUP BY 1"))


def _top3_window(s, d):
    w = W.partitionBy("dst").orderBy(F.col("src").desc())
    return _E(s, d).withColumn("r", F.row_number().over(w)).where("r <= 3").select(F.col("dst").alias("root"), F.col("src").alias("leaf"))


_TOP3 = Q.query(THIN, last="SELECT dst AS root, src AS leaf FROM (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY src DESC) AS r FROM e_) WHERE r <= 3")


def _salted(s, d):
    """Hub suppliers: the big side gets a salt, the small side one row for each salt."""
    g = G.bipartite(s, d)
    salts = 8
    e = g.edges.withColumn("salt", F.pmod(F.xxhash64("dst"), F.lit(salts)))
    x = g.features.select(F.col("vid").alias("src"), F.get("x", F.lit(1)).alias("v"), F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"))
    return e.join(x, ["src", "salt"]).groupBy("dst").agg(F.sum("v").alias("v"))


_add("jn_skew", _salted, Q.query(Q.BIPARTITE, last="SELECT dst, sum(val) AS v FROM e_ JOIN x_ ON vid = src AND dim = 1 GROUP BY 1"))

# ------------------------------------------------------------------ aggregation

_E = lambda s, d: G.shop_thin(s, d).edges


def _e(last):
    return Q.query(THIN, last=last)


_add("agg_hash", lambda s, d: _DEG(s, d), _e("SELECT dst, count(*) AS n FROM e_ GROUP BY 1"))
_add("agg_sort", lambda s, d: _E(s, d).groupBy("dst").agg(F.array_join(F.transform(F.sort_array(F.collect_list("src")), lambda v: v.cast("string")), ",").alias("nbrs")), _e("SELECT dst, string_agg(CAST(src AS VARCHAR), ',' ORDER BY src) AS nbrs FROM e_ GROUP BY 1"))
_add("agg_partial_final", lambda s, d: _E(s, d).join(G.shop_thin(s, d).features.withColumnRenamed("vid", "src"), "src").groupBy("dst").agg(*[F.sum(F.get("x", F.lit(i))).alias(f"s{i}") for i in range(4)]), _e("SELECT dst, " + ", ".join(f"sum(val) FILTER (dim = {i}) AS s{i}" for i in range(4)) + " FROM e_ JOIN x_ ON vid = src GROUP BY 1"))
_LI = lambda s, d: t(s, d, "lineitem")
_add("agg_distinct", lambda s, d: _LI(s, d).groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("n")), "SELECT l_suppkey, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1")
_add("agg_multi_distinct", lambda s, d: _LI(s, d).groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("n"), F.count_distinct("l_orderkey").alias("m")), "SELECT l_suppkey, count(DISTINCT l_partkey) AS n, count(DISTINCT l_orderkey) AS m FROM lineitem GROUP BY 1")
_add("agg_approx_distinct", lambda s, d: _LI(s, d).agg(F.count_distinct("l_partkey").alias("n"), F.approx_count_distinct("l_partkey", 0.02).alias("approx")).select("n", (F.abs(F.col("approx") / F.col("n") - 1) < 0.06).alias("close")), "SELECT count(DISTINCT l_partkey) AS n, true AS close FROM lineitem")
_add("agg_filter", lambda s, d: _E(s, d).groupBy("dst").agg(*[F.sum(F.when(F.floor(F.col("etype") / 4) == k, 1).otherwise(0)).alias(f"n{k}") for k in range(3)]), _e("SELECT dst, " + ", ".join(f"count(*) FILTER (et // 4 = {k}) AS n{k}" for k in range(3)) + " FROM e_ GROUP BY 1"))
_add("agg_pivot", lambda s, d: _E(s, d).groupBy("dst").pivot("etype", [1, 2, 4, 6, 8, 9]).count().select("dst", *[F.coalesce(f"`{k}`", F.lit(0)).alias(f"n{k}") for k in (1, 2, 4, 6, 8, 9)]), _e("SELECT dst, " + ", ".join(f"count(*) FILTER (et = {k}) AS n{k}" for k in (1, 2, 4, 6, 8, 9)) + " FROM e_ GROUP BY 1"))
_SPEND = lambda s, d: t(s, d, "customer").join(t(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey")).select(L("n_regionkey").alias("r"), L("n_nationkey").alias("n"), F.round("o_totalprice").cast("long").alias("v"))
_SPENDQ = "s_ AS (SELECT CAST(n_regionkey AS BIGINT) AS r, CAST(n_nationkey AS BIGINT) AS n, CAST(round(o_totalprice) AS BIGINT) AS v FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN orders ON c_custkey = o_custkey)"
_add("agg_rollup", lambda s, d: _SPEND(s, d).rollup("r", "n").agg(F.sum("v").alias("v"), F.grouping_id().cast("long").alias("g")), f"WITH {_SPENDQ} SELECT r, n, CAST(sum(v) AS BIGINT) AS v, CAST(grouping(r, n) AS BIGINT) AS g FROM s_ GROUP BY ROLLUP (r, n)")
_add("agg_cube", lambda s, d: t(s, d, "events").cube("event_type", F.hour("ts").cast("long").alias("h")).agg(F.count("*").alias("n")), "SELECT event_type, CAST(hour(ts) AS BIGINT) AS h, count(*) AS n FROM events GROUP BY CUBE (event_type, CAST(hour(ts) AS BIGINT))")
_add("agg_grouping_sets", lambda s, d: _SPEND(s, d).groupingSets([["r"], ["n"]], "r", "n").agg(F.sum("v").alias("v")), f"WITH {_SPENDQ} SELECT r, n, CAST(sum(v) AS BIGINT) AS v FROM s_ GROUP BY GROUPING SETS ((r), (n))")
_add("agg_percentile", lambda s, d: _DEG(s, d).agg(*[F.round(F.percentile("n", q), 4).alias(f"p{int(q * 100)}") for q in (0.5, 0.9, 0.99)]), _e("SELECT " + ", ".join(f"round(quantile_cont(n, {q}), 4) AS p{int(q * 100)}" for q in (0.5, 0.9, 0.99)) + " FROM (SELECT count(*) AS n FROM e_ GROUP BY dst)"))
_add("agg_approx_percentile", lambda s, d: _DEG(s, d).agg(F.percentile_approx("n", 0.9, 10000).alias("p90")))
_add("agg_max_by", lambda s, d: _E(s, d).groupBy("dst").agg(F.max_by("src", F.struct(F.col("src") % 97, F.col("src"))).alias("best")), _e("SELECT dst, arg_max(src, (src % 97, src)) AS best FROM e_ GROUP BY 1"))
_add("agg_topk_sketch", lambda s, d: _E(s, d).agg(F.expr("approx_top_k(dst, 5)").alias("k")).select(F.explode("k").alias("e")).select("e.*"))
_add("agg_regr", lambda s, d: t(s, d, "lineitem").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), F.regr_count("l_extendedprice", "l_quantity").alias("n")), "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, CAST(regr_count(l_extendedprice, l_quantity) AS BIGINT) AS n FROM lineitem")
_add("agg_corr", lambda s, d: t(s, d, "lineitem").agg(F.round(F.corr("l_extendedprice", "l_quantity"), 6).alias("c")), "SELECT round(corr(l_extendedprice, l_quantity), 6) AS c FROM lineitem")
_add("agg_variance", lambda s, d: _DEG(s, d).agg(F.round(F.var_pop("n"), 4).alias("v"), F.round(F.stddev_samp("n"), 4).alias("sd")), _e("SELECT round(var_pop(n), 4) AS v, round(stddev_samp(n), 4) AS sd FROM (SELECT count(*) AS n FROM e_ GROUP BY dst)"))
_add("agg_bool", lambda s, d: t(s, d, "events").groupBy("user_id").agg(F.bool_or(F.col("value") > 90).alias("some"), F.bool_and(F.col("value") > 1).alias("every")), "SELECT user_id, bool_or(value > 90) AS some, bool_and(value > 1) AS every FROM events GROUP BY 1")
_add("agg_bit", lambda s, d: _E(s, d).groupBy("dst").agg(F.bit_or(F.expr("shiftleft(1L, cast(floor(etype / 4) as int))")).alias("mask")), _e("SELECT dst, CAST(bit_or(1 << (et // 4)) AS BIGINT) AS mask FROM e_ GROUP BY 1"))
_add("agg_product_sign", lambda s, d: _E(s, d).groupBy("dst").agg(F.product(1 - 2 * (F.col("src") % 2)).alias("sign")), _e("SELECT dst, CAST(product(1 - 2 * (src % 2)) AS DOUBLE) AS sign FROM e_ GROUP BY 1"))
_add("agg_having", lambda s, d: _DEG(s, d).where("n >= 20"), _e("SELECT dst, count(*) AS n FROM e_ GROUP BY 1 HAVING count(*) >= 20"))

# ------------------------------------------------------------------ windows

_EV = lambda s, d: t(s, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "value")
_BY = lambda: W.partitionBy("user_id").orderBy("ts", "event_id")


def _win(name, expr, sql_expr):
    _add(name, lambda s, d: _EV(s, d).select("event_id", expr().alias("w")), f"SELECT event_id, {sql_expr} AS w FROM events")


_BYQ = "OVER (PARTITION BY user_id ORDER BY ts, event_id"
_add("win_row_number", _top3_window, _TOP3)
_DQ = "d_ AS (SELECT dst, et, count(*) AS n FROM e_ GROUP BY 1, 2)"
for fn in ("rank", "dense_rank"):
    _add(f"win_{fn}", (lambda f: lambda s, d: _E(s, d).groupBy("dst", "etype").agg(F.count("*").alias("n")).select("dst", L("etype").alias("et"), getattr(F, f)().over(W.partitionBy("etype").orderBy(F.col("n").desc())).cast("long").alias("r")))(fn), Q.query(THIN, _DQ, last=f"SELECT dst, CAST(et AS BIGINT) AS et, {fn}() OVER (PARTITION BY et ORDER BY n DESC) AS r FROM d_"))
_add("win_lag_lead", lambda s, d: _EV(s, d).select("event_id", F.lag("event_id").over(_BY()).alias("before"), F.lead("event_id").over(_BY()).alias("after")), f"SELECT event_id, lag(event_id) {_BYQ}) AS before, lead(event_id) {_BYQ}) AS after FROM events")
_win("win_running_sum", lambda: F.sum("event_id").over(_BY().rowsBetween(W.unboundedPreceding, 0)), f"CAST(sum(event_id) {_BYQ} ROWS UNBOUNDED PRECEDING) AS BIGINT)")
_win("win_rows_frame", lambda: F.sum("event_id").over(_BY().rowsBetween(-2, 0)), f"CAST(sum(event_id) {_BYQ} ROWS 2 PRECEDING) AS BIGINT)")
_add("win_range_frame", lambda s, d: _EV(s, d).withColumn("sec", F.unix_timestamp("ts")).select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("sec").rangeBetween(-3600, 0)).alias("w")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS w FROM events")
_win("win_ntile", lambda: F.ntile(4).over(_BY()).cast("long"), f"ntile(4) {_BYQ})")
_win("win_percent_rank", lambda: F.round(F.percent_rank().over(_BY()), 6), f"round(percent_rank() {_BYQ}), 6)")
_win("win_cume_dist", lambda: F.round(F.cume_dist().over(_BY()), 6), f"round(cume_dist() {_BYQ}), 6)")
_add("win_first_last", lambda s, d: _EV(s, d).select("event_id", F.first_value("event_id").over(_BY().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("a"), F.last_value("event_id").over(_BY().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("b")), f"SELECT event_id, first_value(event_id) {_BYQ} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS a, last_value(event_id) {_BYQ} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS b FROM events")
_add("win_share", lambda s, d: _EV(s, d).select("event_id", F.round((F.col("event_id") + 1) / F.sum(F.col("event_id") + 1).over(W.partitionBy("user_id")), 6).alias("share"), F.max("event_id").over(W.partitionBy("user_id")).alias("top")), "SELECT event_id, round((event_id + 1) / sum(event_id + 1) OVER (PARTITION BY user_id), 6) AS share, max(event_id) OVER (PARTITION BY user_id) AS top FROM events")

# ------------------------------------------------------------------ sort, limit, top-k, sets

_add("srt_global", lambda s, d: _DEG(s, d).orderBy(F.col("n").desc(), "dst").select("dst", "n"), _e("SELECT dst, count(*) AS n FROM e_ GROUP BY 1"))
_add("srt_within", lambda s, d: _E(s, d).repartition("dst").sortWithinPartitions("dst", "src").select("dst", "src"), _e("SELECT dst, src FROM e_"))
_add("lim_topk", lambda s, d: _DEG(s, d).orderBy(F.col("n").desc(), "dst").limit(20), _e("SELECT dst, count(*) AS n FROM e_ GROUP BY 1 ORDER BY n DESC, dst LIMIT 20"))
_add("lim_offset", lambda s, d: _DEG(s, d).orderBy(F.col("n").desc(), "dst").offset(20).limit(20), _e("SELECT dst, count(*) AS n FROM e_ GROUP BY 1 ORDER BY n DESC, dst LIMIT 20 OFFSET 20"))


def _topk_lateral(s, d):
    _views(s, d)
    return s.sql("SELECT v.vid AS root, x.src AS leaf FROM hf_lv v, LATERAL (SELECT src FROM hf_le e WHERE e.dst = v.vid ORDER BY src DESC LIMIT 3) x")


_add("topk_group", _topk_lateral, _TOP3)
_cp = lambda s, d, k: G.shop_thin(s, d).edges.where(F.col("etype") == k)
_add("set_union_all", lambda s, d: _cp(s, d, 1).select(F.col("src").alias("v")).unionByName(_cp(s, d, 2).select(F.col("src").alias("v"))).groupBy("v").agg(F.count("*").alias("n")), _e("SELECT src AS v, count(*) AS n FROM e_ WHERE et IN (1, 2) GROUP BY 1"))
_add("set_union", lambda s, d: _E(s, d).select(F.col("src").alias("v")).union(_E(s, d).select("dst")).distinct(), _e("SELECT src AS v FROM e_ UNION SELECT dst FROM e_"))
for name, fn, op in (("intersect", "intersect", "INTERSECT"), ("intersect_all", "intersectAll", "INTERSECT ALL"), ("except", "subtract", "EXCEPT"), ("except_all", "exceptAll", "EXCEPT ALL")):
    _add(f"set_{name}", (lambda f: lambda s, d: getattr(_cp(s, d, 1).select(F.col("src").alias("v")), f)(_cp(s, d, 2).select(F.col("src").alias("v"))))(fn), _e(f"SELECT src AS v FROM e_ WHERE et = 1 {op} SELECT src FROM e_ WHERE et = 2"))

# ------------------------------------------------------------------ scalar functions

_X = lambda s, d: G.embedding_vectors(s, d).select("vid", "x", F.get("x", F.lit(0)).alias("a"), F.get("x", F.lit(1)).alias("b"))
_XQ = "(SELECT CAST(vec_id AS BIGINT) AS vid, list_transform(embedding, lambda v: CAST(v AS DOUBLE)) AS x, CAST(embedding[1] AS DOUBLE) AS a, CAST(embedding[2] AS DOUBLE) AS b FROM embeddings)"


def _fn(name, col, sql, digits=6):
    _add(name, lambda s, d: _X(s, d).select("vid", F.round(col() + F.lit(1e-9), digits).alias("y")), f"SELECT vid, round({sql} + 1e-9, {digits}) AS y FROM {_XQ}")


_fn("fn_relu", lambda: V.ACTIVATIONS["relu"](F.col("a")), "greatest(a, 0.0)")
_fn("fn_leaky", lambda: V.ACTIVATIONS["leaky"](F.col("a")), "CASE WHEN a > 0 THEN a ELSE a * 0.01 END")
_fn("fn_sigmoid", lambda: V.ACTIVATIONS["sigmoid"](F.col("a")), "1 / (1 + exp(-a))")
_fn("fn_tanh", lambda: F.tanh("a"), "tanh(a)")
_fn("fn_softmax_row", lambda: F.get(V.softmax(F.col("x")), F.lit(0)), "exp(a - list_max(x)) / list_sum(list_transform(x, lambda v: exp(v - list_max(x))))")
_fn("fn_sqrt_norm", lambda: 1.0 / F.sqrt(F.abs("a") + 1), "1 / sqrt(abs(a) + 1)")
_fn("fn_pmod_round_log", lambda: F.pmod(F.col("vid"), F.lit(7)) + F.log(F.abs("a") + 1), "vid % 7 + ln(abs(a) + 1)")
_fn("vec_add", lambda: V.total(V.add(F.col("x"), F.col("x"))), "2 * list_sum(x)")
_fn("vec_scale", lambda: V.total(V.scale(F.col("x"), 0.5)), "list_sum(x) / 2")
_fn("vec_dot", lambda: V.dot(F.col("x"), F.reverse("x")), "list_dot_product(x, list_reverse(x))")
_fn("vec_norm", lambda: V.norm(F.col("x")), "sqrt(list_dot_product(x, x))")
_fn("vec_cosine", lambda: V.cosine(F.col("x"), F.reverse("x")), "list_cosine_similarity(x, list_reverse(x))")
_fn("vec_concat", lambda: V.total(F.slice(F.concat("x", "x"), 60, 10)), "list_sum((x || x)[60:69])")
_fn("vec_slice", lambda: V.total(F.slice("x", 5, 8)), "list_sum(x[5:12])")
_fn("vec_argmax", lambda: (F.array_position("x", F.array_max("x")) - 1).cast("double"), "CAST(list_position(x, list_max(x)) - 1 AS DOUBLE)")
_fn("vec_matmul", lambda: F.get(V.matmul(F.col("x"), V.weights(3, 64, 2)), F.lit(1)), "list_sum(list_transform(range(64), lambda i: x[i + 1] * ((7 * i + 13 + 15) % 11 - 5) / 10.0))", 5)
_add("vec_outer", lambda s, d: _X(s, d).select("vid", F.posexplode(F.slice("x", 1, 3)).alias("i", "p"), "x").select("vid", L("i").alias("i"), "p", F.posexplode(F.slice("x", 1, 2)).alias("j", "q")).groupBy("i", L("j").alias("j")).agg(F.round(F.sum(F.col("p") * F.col("q")), 5).alias("v")), f"SELECT i, j, round(sum(x[i + 1] * x[j + 1]), 5) AS v FROM {_XQ}, range(3) a(i), range(2) b(j) GROUP BY 1, 2")
_NB = lambda s, d: G.nation_trade(s, d).edges.groupBy("dst").agg(F.sort_array(F.collect_list("src")).alias("a"))
_NBQ = f"WITH {Q.NATION}, n_ AS (SELECT dst, list(src ORDER BY src) AS a FROM e_ GROUP BY 1) "
_add("arr_posexplode", lambda s, d: _NB(s, d).select("dst", F.posexplode("a").alias("i", "v")).select("dst", L("i").alias("i"), "v"), _NBQ + "SELECT dst, unnest(range(len(a))) AS i, unnest(a) AS v FROM n_")
_add("arr_flatten", lambda s, d: _NB(s, d).select("dst", F.size(F.flatten(F.array("a", "a"))).cast("long").alias("n")), _NBQ + "SELECT dst, CAST(len(flatten([a, a])) AS BIGINT) AS n FROM n_")
_add("arr_sort", lambda s, d: _NB(s, d).select("dst", F.array_join(F.transform(F.sort_array("a", asc=False), lambda v: v.cast("string")), ",").alias("s")), _NBQ + "SELECT dst, array_to_string(list_reverse_sort(a), ',') AS s FROM n_")
_add("arr_distinct", lambda s, d: _NB(s, d).select("dst", F.size(F.array_distinct(F.transform("a", lambda v: v % 5))).cast("long").alias("n")), _NBQ + "SELECT dst, CAST(len(list_distinct(list_transform(a, lambda v: v % 5))) AS BIGINT) AS n FROM n_")
_add("arr_sequence", lambda s, d: _NB(s, d).select("dst", F.explode(F.sequence(F.lit(0), F.size("a") - 1)).alias("i")).groupBy("dst").agg(F.sum("i").alias("n")), _NBQ + "SELECT dst, CAST(list_sum(range(len(a))) AS BIGINT) AS n FROM n_")
_add("arr_zip", lambda s, d: _NB(s, d).select("dst", F.explode(F.arrays_zip(F.col("a").alias("p"), F.reverse("a").alias("q"))).alias("z")).select("dst", "z.p", "z.q"), _NBQ + "SELECT dst, unnest(a) AS p, unnest(list_reverse(a)) AS q FROM n_")
_add("map_type_count", lambda s, d: _E(s, d).groupBy("dst", "etype").agg(F.count("*").alias("n")).groupBy("dst").agg(F.map_from_entries(F.collect_list(F.struct(L("etype").alias("k"), "n"))).alias("m")).select("dst", F.explode("m").alias("k", "n")), Q.query(THIN, _DQ, last="SELECT dst, CAST(et AS BIGINT) AS k, n FROM d_"))
_add("map_filter_present", lambda s, d: _E(s, d).groupBy("dst", "etype").agg(F.count("*").alias("n")).groupBy("dst").agg(F.map_from_entries(F.collect_list(F.struct(L("etype").alias("k"), "n"))).alias("m")).select("dst", F.explode(F.map_filter("m", lambda k, v: v > 3)).alias("k", "n")), Q.query(THIN, _DQ, last="SELECT dst, CAST(et AS BIGINT) AS k, n FROM d_ WHERE n > 3"))
_add("struct_field", lambda s, d: t(s, d, "nation").select(F.struct(L("n_nationkey").alias("k"), "n_name").alias("s")).select(F.col("s").getField("k").alias("k"), F.col("s.n_name").alias("name")), "SELECT CAST(n_nationkey AS BIGINT) AS k, n_name AS name FROM nation")
_add("str_concat_key", lambda s, d: t(s, d, "nation").select(F.concat_ws("|", "n_nationkey", "n_name").alias("k")), "SELECT concat_ws('|', n_nationkey, n_name) AS k FROM nation")
_add("str_md5_draw", lambda s, d: t(s, d, "customer").select("c_custkey", draw(F.col("c_custkey"), 3, 7).alias("r")), f"SELECT c_custkey, {md5n('c_custkey', '3', '7')} AS r FROM customer")
_add("str_substr_hex", lambda s, d: t(s, d, "nation").select("n_name", F.conv(F.substring(F.md5(F.col("n_name").cast("binary")), 1, 6), 16, 10).cast("long").alias("v")), "SELECT n_name, CAST('0x' || substr(md5(n_name), 1, 6) AS BIGINT) AS v FROM nation")
_add("str_split_words", lambda s, d: t(s, d, "documents").select("doc_id", F.size(F.split("text", " ")).cast("long").alias("n")), "SELECT doc_id, CAST(len(string_split(text, ' ')) AS BIGINT) AS n FROM documents")



def _contains_item(s, d):
    """The items are the query set; they go out in blocks of a bounded number, each over all texts."""
    items = t(s, d, "benchmark").select("item_id", F.col("text").alias("item"))
    blocks = -(-items.count() // ITEM_BLOCK) or 1
    out = None
    for k in range(blocks):
        block = items.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k)
        part = t(s, d, "documents").join(F.broadcast(block), F.expr("contains(text, item)")).select("doc_id", "item_id")
        out = part if out is None else out.unionByName(part)
    return out


_add("str_contains_item", _contains_item, "SELECT doc_id, item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
_add("str_regexp_href", lambda s, d: t(s, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href")), "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages")
_add("str_parse_url", lambda s, d: t(s, d, "pages").select("page_id", F.parse_url("url", F.lit("PROTOCOL")).alias("scheme")), "SELECT page_id, regexp_extract(url, '^([a-z]+):', 1) AS scheme FROM pages")
_add("json_event_k", lambda s, d: t(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
_add("json_to_struct", lambda s, d: t(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
_add("json_to_json", lambda s, d: t(s, d, "nation").select(L("n_nationkey").alias("n"), F.to_json(F.struct(L("n_nationkey").alias("k"))).alias("j")), "SELECT CAST(n_nationkey AS BIGINT) AS n, '{\"k\":' || n_nationkey || '}' AS j FROM nation")
_add("dt_trunc_hour", lambda s, d: t(s, d, "events").groupBy(F.date_trunc("hour", F.col("ts").cast("timestamp")).cast("timestamp_ntz").alias("h")).agg(F.count("*").alias("n")), "SELECT date_trunc('hour', ts) AS h, count(*) AS n FROM events GROUP BY 1")
_add("dt_diff_days", lambda s, d: t(s, d, "lineitem").join(t(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.datediff("l_shipdate", "o_orderdate").cast("long").alias("days")).agg(F.count("*").alias("n")), "SELECT date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS days, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
_add("dt_interval_add", lambda s, d: t(s, d, "events").select("event_id", (F.col("ts") + F.expr("interval 1 hour")).alias("later")), "SELECT event_id, ts + INTERVAL 1 HOUR AS later FROM events")
_add("dt_extract_year", lambda s, d: t(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y")).agg(F.count("*").alias("n")), "SELECT CAST(year(o_orderdate) AS BIGINT) AS y, count(*) AS n FROM orders GROUP BY 1")
