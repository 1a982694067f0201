"""Neighbour selection and dependency hierarchies."""

from __future__ import annotations

from pyspark.sql import functions as F

from hopfold import graph as G
from hopfold.operators import hierarchy as H
from hopfold.operators import select as S
from hopfold.queries import sqltext as Q

THIN = Q.GRAPHS["shop_thin"]
QUERIES: dict = {}
ORACLES: dict = {}


def _add(name, fn, sql=None):
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


def _leaf(h):
    return h.records.select("root", F.get("leaves", F.lit(0)).alias("leaf"))


def _weighted(h):
    return h.records.select("root", F.get("leaves", F.lit(0)).alias("leaf"), F.col("weight").cast("long").alias("visits"))


_add("sel_direct", lambda s, d: _leaf(S.select_direct(G.shop_thin(s, d))), Q.query(THIN, last="SELECT dst AS root, src AS leaf FROM e_"))
_WALK = (10, 3, 10)


def _walk_sql(epoch: int = 0) -> str:
    return Q.query(THIN, Q.walks(10, 3, 42, epoch), Q.visits(3, 10), last="SELECT root, leaf, visits FROM top_")


_add("sel_walk_top", lambda s, d: _weighted(S.select_walks(G.shop_thin(s, d), *_WALK)), _walk_sql())
_add("sel_walk_epoch1", lambda s, d: _weighted(S.select_walks(G.shop_thin(s, d), *_WALK, epoch=1)), _walk_sql(1))
_add("sel_walk_trace", lambda s, d: S.walk_traces(G.shop_thin(s, d), 3, 3), Q.query(THIN, Q.walks(3, 3), last=" UNION ALL ".join(f"SELECT root, walk, CAST({h} AS BIGINT) AS step, vid FROM s{h}_" for h in range(4))))


def _weighted_walk_sql() -> str:
    parts = ["r_ AS (SELECT src, dst, sum(weight) OVER (PARTITION BY src ORDER BY dst) AS upto, sum(weight) OVER (PARTITION BY src) AS al FROM e_ WHERE weight > 0)", "s0_ AS (SELECT vid AS root, k AS walk, vid FROM v_, range(20) t(k))"]
    for h in range(1, 4):
        u = f"(CAST(CAST('0x' || substr(md5(concat_ws('|', root, walk, {h}, 0, 42)), 1, 8) AS BIGINT) AS DOUBLE) + 0.5) / 4294967296"
        parts.append(f"s{h}_ AS (SELECT root, walk, arg_min(dst, upto) AS vid FROM (SELECT *, {u} AS u FROM s{h - 1}_) JOIN r_ ON src = vid AND upto >= u * al GROUP BY 1, 2)")
    return Q.query(Q.NATION, *parts, Q.visits(3, 5), last="SELECT root, leaf, visits FROM top_")


_add("sel_walk_weighted", lambda s, d: _weighted(S.select_weighted_walks(G.nation_trade(s, d), 20, 3, 5)), _weighted_walk_sql())


def _digest(rows):
    """(root, type_rank, n, sums): instances of a root and type, with sums that tell them apart."""
    return rows.groupBy("root", F.col("type_rank").cast("long").alias("type_rank")).agg(F.count("*").alias("n"), F.sum(F.get("leaves", F.lit(1))).alias("sum_mid"), F.sum(F.get("leaves", F.lit(1)) % 1009 * (F.get("leaves", F.lit(2)) % 1013)).alias("mixed"))


_DIGEST = "SELECT root, CAST(t AS BIGINT) AS type_rank, count(*) AS n, CAST(sum(m) AS BIGINT) AS sum_mid, CAST(sum(m % 1009 * (e % 1013)) AS BIGINT) AS mixed FROM i_ GROUP BY 1, 2"
_add("sel_metapath", lambda s, d: _digest(S.select_metapaths(G.shop_thin(s, d)).records), Q.query(THIN, Q.metapaths(), last=_DIGEST))
_add("sel_metapath_walkform", lambda s, d: _digest(S.select_metapaths(G.shop_thin(s, d), simple=False).records), Q.query(THIN, Q.metapaths(False), last=_DIGEST))


def _late(s, d):
    rows = S.select_metapaths_late_filter(G.shop_thin(s, d), (0, 1, 0))
    return rows.groupBy(F.col("v0").alias("root")).agg(F.count("*").alias("n"), F.sum("v1").alias("sum_mid"), F.sum("v2").alias("sum_end"))


_LATE = "SELECT root, count(*) AS n, CAST(sum(m) AS BIGINT) AS sum_mid, CAST(sum(e) AS BIGINT) AS sum_end FROM i_ WHERE t = 0 GROUP BY 1"
_add("sel_metapath_gas", _late, Q.query(THIN, Q.metapaths(), last=_LATE))
_add(
    "sel_metapath_capped",
    lambda s, d: _digest(S.select_metapaths(G.shop_thin(s, d), max_per_root=5).records),
    Q.query(
        THIN, Q.metapaths(name="all_"),
        "i_ AS (SELECT root, t, m, e FROM (SELECT *, row_number() OVER (PARTITION BY root, t ORDER BY CAST('0x' || substr(md5(concat_ws('|', root || '|' || m || '|' || e, 42)), 1, 8) AS BIGINT), m, e) AS r FROM all_) WHERE r <= 5)",
        last=_DIGEST,
    ),
)

_SETS = "sets_ AS (SELECT k AS set_no, vid AS leaf FROM (SELECT k, vid, row_number() OVER (PARTITION BY k ORDER BY CAST('0x' || substr(md5(concat_ws('|', vid, k, 42)), 1, 8) AS BIGINT), vid) AS r FROM v_, range(3) t(k)) WHERE r <= 5)"
_add("sel_anchor_sets", lambda s, d: S.anchor_sets(G.shop_thin(s, d), 3, 5), Q.query(THIN, _SETS, last="SELECT set_no, leaf FROM sets_"))

TURNS = """c_ AS (SELECT conv_id, dense_rank() OVER (ORDER BY conv_id) AS rk FROM (SELECT DISTINCT conv_id FROM conversations)),
t_ AS (SELECT {id} * 16 + turn AS vid, {id} AS c, turn, length(text) AS n FROM conversations JOIN c_ USING (conv_id)),
e_ AS (SELECT a.vid AS src, b.vid AS dst FROM t_ a JOIN t_ b ON a.c = b.c AND b.turn = a.turn + 1 UNION ALL SELECT b.vid, a.vid FROM t_ a JOIN t_ b ON a.c = b.c AND b.turn = a.turn + 1)"""


def turns_sql() -> str:
    return TURNS.format(id="CAST(conv_id AS BIGINT)")


_add(
    "sel_rings",
    lambda s, d: S.ring_pairs(G.turn_chain(s, d), 3).select("root", F.col("dist").cast("long").alias("dist"), "leaf"),
    Q.query(turns_sql(), last="SELECT a.vid AS root, CAST(abs(a.turn - b.turn) AS BIGINT) AS dist, b.vid AS leaf FROM t_ a JOIN t_ b ON a.c = b.c AND abs(a.turn - b.turn) BETWEEN 1 AND 3"),
)


def _custom(s, d):
    g = G.shop_thin(s, d)
    suppliers = lambda g: g.edges.where("etype = 2").groupBy(F.col("src").alias("root")).agg(F.sort_array(F.collect_set("dst")).alias("leaves"))
    parts = lambda g: g.edges.where("etype = 1").groupBy(F.col("src").alias("root")).agg(F.array(F.min("dst"), F.max("dst")).alias("leaves"))
    return S.select_custom(g, [suppliers, parts]).records.select("root", F.col("type_rank").cast("long").alias("type_rank"), F.array_join(F.transform("leaves", lambda v: v.cast("string")), ",").alias("leaves"))


_add(
    "sel_custom", _custom,
    Q.query(THIN, last="SELECT src AS root, CAST(0 AS BIGINT) AS type_rank, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS leaves FROM e_ WHERE et = 2 GROUP BY 1 UNION ALL SELECT src, 1, min(dst) || ',' || max(dst) FROM e_ WHERE et = 1 GROUP BY src"),
)


def _by_vertex(s, d):
    """For every vertex: its neighbours of the smallest edge type one by one, and its first and last neighbour as a pair."""
    ids = lambda nbrs: F.transform(nbrs, lambda x: x["vid"])
    lowest = lambda root, nbrs: F.transform(F.filter(nbrs, lambda x: x["etype"] == F.array_min(F.transform(nbrs, lambda y: y["etype"]))), lambda x: F.array(x["vid"]))
    ends = lambda root, nbrs: F.array(F.array(F.array_min(ids(nbrs)), F.array_max(ids(nbrs))))
    return _text(S.select_by_vertex(G.shop_thin(s, d), [lowest, ends]).records)


_add(
    "sel_custom_vertex", _by_vertex,
    Q.query(THIN, "lo_ AS (SELECT dst, min(et) AS et FROM e_ GROUP BY 1)", last="SELECT e_.dst AS root, CAST(0 AS BIGINT) AS type_rank, CAST(src AS VARCHAR) AS leaves FROM e_ JOIN lo_ ON lo_.dst = e_.dst AND lo_.et = e_.et UNION ALL SELECT dst, 1, min(src) || ',' || max(src) FROM e_ GROUP BY dst"),
)
_add(
    "sel_direct_hier",
    lambda s, d: S.select_direct_by_type(G.shop_thin(s, d)).records.select("root", F.col("type_rank").cast("long").alias("type_rank"), F.get("leaves", F.lit(0)).alias("leaf")),
    Q.query(THIN, last="SELECT dst AS root, CAST(et // 4 AS BIGINT) AS type_rank, src AS leaf FROM e_"),
)
_add(
    "sel_direct_as_custom",
    lambda s, d: _leaf(S.select_custom(G.shop_thin(s, d), [lambda g: g.edges.select(F.col("dst").alias("root"), F.array("src").alias("leaves"))])),
    Q.query(THIN, last="SELECT dst AS root, src AS leaf FROM e_"),
)
_SAMPLED = "SELECT root, leaf FROM (SELECT dst AS root, src AS leaf, row_number() OVER (PARTITION BY dst ORDER BY CAST('0x' || substr(md5(concat_ws('|', dst, src, 0, 42)), 1, 8) AS BIGINT), src) AS r FROM e_) WHERE r <= 4"
_add("sel_sampled", lambda s, d: _leaf(S.select_sampled(G.shop_thin(s, d), 4)), Q.query(THIN, last=_SAMPLED))

# ------------------------------------------------------------------ hierarchies


def _text(rows):
    return rows.select("root", F.col("type_rank").cast("long").alias("type_rank"), F.array_join(F.col("leaves").cast("array<string>"), ",").alias("leaves"))


_CP = "p0_ AS (SELECT * FROM i_ WHERE t IN (0, 2))"
_PAIR = ((0, 1, 0), (1, 0, 1))


def _small(s, d):
    """Two patterns on the thin graph: their instances number in the tens of thousands. All patterns on the whole one."""
    return S.select_metapaths(G.shop_thin(s, d), S.SHOP_PATTERNS if G.is_whole() else _PAIR)


SMALL = "s_ AS (SELECT root, CAST(t // 2 AS BIGINT) AS t, m, e FROM i_ WHERE t IN (0, 2)),\nn_ AS (SELECT *, row_number() OVER (PARTITION BY root, t ORDER BY m, e) - 1 AS i FROM s_)"


def _small_sql(last: str, *more: str) -> str:
    return Q.query(THIN, Q.metapaths(), SMALL, *more, last=last)


_add("hier_records", lambda s, d: _text(_small(s, d).records), _small_sql("SELECT root, t AS type_rank, root || ',' || m || ',' || e AS leaves FROM s_"))


def _build(s, d):
    h = _small(s, d)
    return H.build_hierarchy(h.records, h.tree, width=3, paths=h.paths).level_sizes()


_add(
    "hier_build", _build,
    _small_sql("SELECT CAST(3 AS BIGINT) AS gap, count(*) * 3 AS links, count(*) AS dsts FROM s_ UNION ALL SELECT 2, count(*), count(DISTINCT root || '/' || t) FROM s_ UNION ALL SELECT 1, count(DISTINCT root || '/' || t), count(DISTINCT root) FROM s_"),
)
_add("hier_level", lambda s, d: _small(s, d).level(3), _small_sql("SELECT root || '/' || t || '/' || i AS dst, CAST(unnest([root, m, e]) AS VARCHAR) AS src FROM n_"))
_add("hier_level2", lambda s, d: _small(s, d).level(2), _small_sql("SELECT root || '/' || t AS dst, root || '/' || t || '/' || i AS src FROM n_"))
_add("hier_ranks", lambda s, d: H.local_ranks(_small(s, d).records.select(F.explode("leaves").alias("v")), "v"), _small_sql("SELECT v AS id, row_number() OVER (ORDER BY v) - 1 AS rank FROM (SELECT DISTINCT unnest([root, m, e]) AS v FROM s_)"))


def _csc(s, d):
    packed = H.pack_csc(S.select_direct(G.nation_trade(s, d)).records.select(F.col("root").alias("dst"), F.get("leaves", F.lit(0)).alias("src")))
    return packed.select("dst", "n", "offset", F.array_join(F.transform("srcs", lambda v: v.cast("string")), ",").alias("srcs"))


_add("hier_csc", _csc, Q.query(Q.NATION, last="SELECT dst, n, CAST(coalesce(sum(n) OVER (ORDER BY dst ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS offset, srcs FROM (SELECT dst, count(*) AS n, string_agg(CAST(src AS VARCHAR), ',' ORDER BY src) AS srcs FROM e_ GROUP BY 1)"))


def _joined(col):
    return F.array_join(F.col(col).cast("array<string>"), ",").alias(col)


_add(
    "hier_pack",
    lambda s, d: H.pack_compact(_small(s, d)).select("root", _joined("type_offsets"), _joined("leaf_offsets"), _joined("leaves")),
    _small_sql(
        """SELECT root, '0,' || count(*) FILTER (t = 0) || ',' || count(*) AS type_offsets, array_to_string(list_transform(range(count(*) + 1), lambda x: x * 3), ',') AS leaf_offsets,
  string_agg(root || ',' || m || ',' || e, ',' ORDER BY t, m, e) AS leaves FROM s_ GROUP BY root"""
    ),
)
_add("hier_unpack", lambda s, d: _text((lambda h: H.unpack(H.pack_compact(h), h.tree))(_small(s, d)).records), _small_sql("SELECT root, t AS type_rank, root || ',' || m || ',' || e AS leaves FROM s_"))


def size_sql(graph: str, inst: str, types: int, flat: bool, nodes: int) -> str:
    """Layout sizes; ``inst`` must give (root, n_leaves)."""
    forms = {"coo": "2 * L", "csc_all": "L + V + 1", "compact": "L + V + 1"} if flat else {"coo": f"2 * (L + I + R * {types})", "csc_all": f"(L + V + 1) + (2 * I + 1) + R * {2 * types + 1}", "compact": f"(L + V + 1) + (R * {types} + 1) + {nodes}"}
    rows = " UNION ALL ".join(f"SELECT '{k}' AS layout, CAST({v} AS BIGINT) AS elements, CAST(E + V + 1 AS BIGINT) AS graph_elements FROM z_" for k, v in forms.items())
    return f"z_ AS (SELECT sum(n_leaves) AS L, count(*) AS I, count(DISTINCT root) AS R, (SELECT count(*) FROM v_) AS V, (SELECT count(*) FROM e_) AS E FROM ({inst})),\nrows_ AS ({rows})"


_SIZE_OUT = "SELECT layout, elements, graph_elements, round(elements / graph_elements, 4) AS ratio FROM rows_"


def _size(kind):
    def run(s, d):
        g = G.shop_thin(s, d)
        return H.hierarchy_size({"metapath": S.select_metapaths, "direct": S.select_direct, "walks": S.select_walks}[kind](g), g)

    return run


_add("hier_size", _size("metapath"), Q.query(THIN, Q.metapaths(), size_sql("", "SELECT root, 3 AS n_leaves FROM i_", 6, False, 7), last=_SIZE_OUT))
_add("hier_size_direct", _size("direct"), Q.query(THIN, size_sql("", "SELECT dst AS root, 1 AS n_leaves FROM e_", 1, True, 1), last=_SIZE_OUT))
_add("hier_size_walks", _size("walks"), Q.query(THIN, Q.walks(10, 3), Q.visits(3, 10), size_sql("", "SELECT root, 1 AS n_leaves FROM top_", 1, True, 1), last=_SIZE_OUT))
