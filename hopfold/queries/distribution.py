"""Placement, balancing, communication, baselines and measures."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from hopfold import graph as G
from hopfold.functions import vector as V
from hopfold.operators import balance as B
from hopfold.operators import baselines as Bl
from hopfold.operators import folds as Fo
from hopfold.operators import measures as M
from hopfold.operators import select as S
from hopfold.operators.strategies import fold_hierarchy
from hopfold.operators.update import update
from hopfold.plans import layers as L
from hopfold.queries import sqltext as Q
from hopfold.staging import stage

THIN, COBUY, NATION = Q.GRAPHS["shop_thin"], Q.COBUY, Q.NATION
QUERIES: dict = {}
ORACLES: dict = {}


def _add(name, fn, sql=None):
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


def md5n(*parts: str) -> str:
    return "CAST('0x' || substr(md5(concat_ws('|', " + ", ".join(parts) + ")), 1, 8) AS BIGINT)"


K = 8
_PARTS = f"p_ AS (SELECT vid, {md5n('vid')} % {K} AS part FROM v_)"
_add("part_hash", lambda s, d: B.hash_parts(G.shop_thin(s, d).vertices, K), Q.query(THIN, _PARTS, last="SELECT vid, part FROM p_"))
_add("part_labelprop", lambda s, d: B.labelprop_parts(G.shop_thin(s, d), K))
_ROUND = """vt_ AS (SELECT dst AS vid, part, count(*) AS n FROM (SELECT DISTINCT src, dst FROM e_) JOIN p_ ON vid = src GROUP BY 1, 2),
b_ AS (SELECT vid, part FROM (SELECT *, row_number() OVER (PARTITION BY vid ORDER BY n DESC, part) AS r FROM vt_) WHERE r = 1),
r_ AS (SELECT p_.vid, coalesce(b_.part, p_.part) AS part FROM p_ LEFT JOIN b_ USING (vid))"""
_add("part_labelprop_round", lambda s, d: (lambda g: B.labelprop_round(g, B.hash_parts(g.vertices, K)))(G.shop_thin(s, d)), Q.query(THIN, _PARTS, _ROUND, last="SELECT vid, part FROM r_"))


def _metrics(s, d):
    return B.cost_metrics(S.select_metapaths(G.shop_thin(s, d)), 4)


_N = ", ".join(f"count(*) FILTER (t = {t}) AS n{t}" for t in range(6))
_COST = f"c_ AS (SELECT root, {_N}, count(*) AS n FROM i_ GROUP BY 1)"
_add(
    "cost_metrics",
    lambda s, d: _metrics(s, d).select("root", *[F.get("n", F.lit(t)).alias(f"n{t}") for t in range(6)], F.array_max("m").alias("m")),
    Q.query(THIN, Q.metapaths(), _COST, last="SELECT root, n0, n1, n2, n3, n4, n5, CAST(12 AS BIGINT) AS m FROM c_"),
)
_add("cost_static", lambda s, d: B.static_cost(_metrics(s, d)), Q.query(THIN, Q.metapaths(), _COST, last="SELECT root, CAST(n * 12 AS DOUBLE) AS cost FROM c_"))


def _logged(s, d):
    """Metrics with a cost of planted form 3 + 2 n + 0.5 m."""
    m = _metrics(s, d)
    n = F.aggregate("n", F.lit(0).cast("long"), lambda a, x: a + x)
    return m.withColumn("cost", 3.0 + 2.0 * n + 0.5 * (n * 12))


_TERM = "t_ AS (SELECT [1.0, n, n * 12.0, n * n * 1.0, n * n * 12.0, 3 + 2.0 * n + 6.0 * n] AS t FROM c_)"
_add(
    "cost_fit_sums", lambda s, d: B.gram(_logged(s, d)).select("i", "j", F.round("value", 1).alias("value")),
    Q.query(THIN, Q.metapaths(), _COST, _TERM, last="SELECT i, j, round(sum(CAST(t[i + 1] AS DOUBLE) * CAST(t[j + 1] AS DOUBLE)), 1) AS value FROM t_, range(5) a(i), range(6) b(j) WHERE j >= i GROUP BY 1, 2"),
)


def _fit_error(s, d):
    rows = stage(_logged(s, d), "log")
    got = B.fit_cost(rows).predict(rows).withColumnRenamed("cost", "guess")
    return rows.join(got, "root").agg(F.count("*").alias("n"), F.round(F.max(F.abs(F.col("cost") - F.col("guess")) / F.col("cost")), 4).alias("worst"))


_add("cost_fit", _fit_error, Q.query(THIN, Q.metapaths(), _COST, last="SELECT count(*) AS n, CAST(0 AS DOUBLE) AS worst FROM c_"))
_add("cost_log_sample", lambda s, d: B.sample_log(_metrics(s, d), 0.25).select("root"), Q.query(THIN, Q.metapaths(), _COST, last=f"SELECT root FROM c_ WHERE {md5n('root', chr(39) + 'log' + chr(39), '1')} < {2**30}"))


def _cost_parts(s, d):
    g = G.shop_thin(s, d)
    return g, S.select_metapaths(g), B.hash_parts(g.vertices, K)


def _balance(s, d):
    _, h, p = _cost_parts(s, d)
    return B.balance_factor(B.static_cost(B.cost_metrics(h, 4)), p).select("part", "cost", F.round("factor", 4).alias("factor"))


_PC = "pc_ AS (SELECT part, CAST(coalesce(sum(n * 12), 0) AS DOUBLE) AS cost FROM p_ LEFT JOIN c_ ON root = vid GROUP BY 1)"
_add("balance_factor", _balance, Q.query(THIN, Q.metapaths(), _COST, _PARTS, _PC, last="SELECT part, cost, round(cost / avg(cost) OVER (), 4) AS factor FROM pc_"))
_IND = "ind_ AS (SELECT DISTINCT root AS a, b FROM (SELECT root, unnest([root, m, e]) AS b FROM i_) WHERE root <> b)"
_add(
    "induced_graph",
    lambda s, d: B.induced_graph(S.select_metapaths(G.shop_thin(s, d))).groupBy("a").agg(F.count("*").alias("n"), F.sum("b").alias("sum_b")),
    Q.query(THIN, Q.metapaths(), _IND, last="SELECT a, count(*) AS n, CAST(sum(b) AS BIGINT) AS sum_b FROM ind_ GROUP BY 1"),
)


def _cut(s, d):
    _, h, p = _cost_parts(s, d)
    return B.cut_edges(B.induced_graph(h), p)


_add("plan_cut", _cut, Q.query(THIN, Q.metapaths(), _IND, _PARTS, last="SELECT count(*) FILTER (x.part <> y.part) AS cut FROM ind_ JOIN p_ x ON x.vid = a JOIN p_ y ON y.vid = b"))


def toy_balancer(s):
    """Costs, induced edges and parts of the balancing example: A..I are 0..8."""
    ids = {n: k for k, n in enumerate("ABCDEFGHI")}
    pairs = "AC AD AE AF AH BC BD IF IH GF GH GA".split()
    induced = s.createDataFrame([(ids[a], ids[b]) for a, b in pairs], "a long, b long")
    costs = s.createDataFrame([(ids[n], float(c)) for n, c in {"A": 300, "B": 60, "G": 240, "I": 60}.items()], "root long, cost double")
    parts = s.createDataFrame([(ids[n], 0 if n in "BCDE" else 1) for n in ids], "vid long, part long")
    return induced, costs, parts


_MOVES = {"none": [], "one": [(0, 0, 1)], "two": [(4, 1, 0), (12, 1, 0)]}


def _example_plans(s, d):
    """Cut, heaviest and lightest part of customers and suppliers in two parts: as they are, after one move and after two."""
    g = G.bipartite(s, d)
    induced = stage(g.edges.where("etype = 2").select(F.col("src").alias("a"), F.col("dst").alias("b")), "induced")
    costs = stage(induced.groupBy(F.col("a").alias("root")).agg(F.count("*").cast("double").alias("cost")), "costs")
    parts = stage(g.vertices.select("vid", F.pmod(F.floor(F.col("vid") / 4), F.lit(2)).cast("long").alias("part")), "parts")
    out = None
    for name, moves in _MOVES.items():
        after = B.apply_moves(parts, moves)
        heavy = B.balance_factor(costs, after).agg(F.max("cost").alias("heaviest"), F.min("cost").alias("lightest"))
        row = B.cut_edges(induced, after).crossJoin(heavy).select(F.lit(name).alias("plan"), "cut", "heaviest", "lightest")
        out = row if out is None else out.unionByName(row)
    return out


_PLANNED = "pp_ AS (" + " UNION ALL ".join(f"SELECT '{n}' AS plan, vid, CAST(" + ("CASE " + " ".join(f"WHEN vid = {v} THEN {to}" for v, _, to in m) + " ELSE vid // 4 % 2 END" if m else "vid // 4 % 2") + " AS BIGINT) AS part FROM v_" for n, m in _MOVES.items()) + ")"
_add(
    "plan_example", _example_plans,
    Q.query(
        Q.BIPARTITE, "ind_ AS (SELECT src AS a, dst AS b FROM e_ WHERE src % 4 = 0)", "c_ AS (SELECT a AS root, CAST(count(*) AS DOUBLE) AS cost FROM ind_ GROUP BY 1)", _PLANNED,
        "ct_ AS (SELECT x.plan, count(*) FILTER (x.part <> y.part) AS cut FROM ind_ JOIN pp_ x ON x.vid = a JOIN pp_ y ON y.vid = b AND y.plan = x.plan GROUP BY 1)",
        "h_ AS (SELECT plan, max(cost) AS heaviest, min(cost) AS lightest FROM (SELECT plan, part, sum(coalesce(cost, 0)) AS cost FROM pp_ LEFT JOIN c_ ON root = vid GROUP BY 1, 2) GROUP BY 1)", last="SELECT plan, cut, heaviest, lightest FROM ct_ JOIN h_ USING (plan)",
    ),
)


def _plan_candidates(s, d):
    """Region of the overloaded part of the example within the budget of 330, grown from H."""
    induced, costs, parts = toy_balancer(s)
    members = parts.where("part = 1").join(costs.withColumnRenamed("root", "vid"), "vid", "left").select("vid", F.coalesce("cost", F.lit(0.0)).alias("cost"))
    return B.grow_region(induced, members, 7, 330.0)


_add("plan_candidates", _plan_candidates, "SELECT * FROM (VALUES (CAST(7 AS BIGINT), CAST(0 AS DOUBLE), true), (0, 300, true), (6, 240, false), (8, 60, false), (5, 0, false)) t(vid, cost, keep)")


def _rebalanced(s, d):
    """Largest part and cut before and after balancing a lopsided placement of the thin shop graph."""
    g = G.shop_thin(s, d, staged=True)
    h = S.select_metapaths(g)
    h = replace(h, paths=h.paths.tallied())
    costs = stage(B.static_cost(B.cost_metrics(h, 4)), "costs")
    parts = stage(g.vertices.select("vid", F.when(F.col("vid") % 3 == 0, F.lit(0)).otherwise(F.pmod(F.col("vid"), F.lit(4))).cast("long").alias("part")), "parts")
    after, plans = B.rebalance(B.induced_paths(h), parts, costs)
    before = B.balance_factor(costs, parts).agg(F.max("factor")).first()[0]
    then = B.balance_factor(costs, after).agg(F.max("factor")).first()[0]
    kept = after.agg(F.count("*").alias("n"), F.count_distinct("vid").alias("v")).first()
    whole = kept["n"] == kept["v"] == g.vertices.count()
    return s.createDataFrame([(float(round(before, 4)), bool(then < before), bool(then <= B.THRESHOLD), len(plans), whole)], "factor_before double, better boolean, within boolean, plans long, whole boolean")


_LOP = "p_ AS (SELECT vid, CASE WHEN vid % 3 = 0 THEN 0 ELSE vid % 4 END AS part FROM v_)"
_add("balance", _rebalanced, Q.query(THIN, Q.metapaths(), _COST, _LOP, _PC, last=f"SELECT round(max(cost) / avg(cost), 4) AS factor_before, true AS better, true AS within, CAST({B.PLANS} AS BIGINT) AS plans, true AS whole FROM pc_"))


def _pairs(g):
    return g.edges.select("src", "dst")


def _placed(s, d):
    g = G.cobuy(s, d)
    p = B.hash_parts(g.vertices, K)
    rows = B.place(g.vertices, p, "vid", K).withColumn("task", F.spark_partition_id()).join(p, "vid")
    return rows.groupBy("part").agg(F.count("*").alias("n"), F.count_distinct("task").alias("tasks"))


_add("place", _placed, Q.query(COBUY, _PARTS, last="SELECT part, count(*) AS n, CAST(1 AS BIGINT) AS tasks FROM p_ GROUP BY 1"))
_SUM = Q.query(COBUY, Q.fold("a_"), last=Q.out("a_"))
_add("partial_fold", lambda s, d: (lambda g: V.long_form(B.fold_partial(_pairs(g), g.features, B.hash_parts(g.vertices, K), Fo.SUM, 4)))(G.cobuy(s, d)), _SUM)
_add("no_partial_fold", lambda s, d: (lambda g: V.long_form(B.fold_remote_raw(_pairs(g), g.features, B.hash_parts(g.vertices, K), Fo.SUM, 4, K)))(G.cobuy(s, d)), _SUM)
_COUNTS = """j_ AS (SELECT src, dst, a.part AS sp, b.part AS dp FROM e_ JOIN p_ a ON a.vid = src JOIN p_ b ON b.vid = dst)"""
_COUNTS_OUT = """SELECT kind, messages, messages * 4 AS vals FROM (SELECT 'raw' AS kind, count(*) AS messages FROM j_ WHERE sp <> dp UNION ALL SELECT 'combined', count(*) FROM (SELECT DISTINCT sp, dst FROM j_ WHERE sp <> dp) UNION ALL SELECT 'local', count(*) FROM j_ WHERE sp = dp)"""


def _counts(graph):
    def run(s, d):
        g = graph(s, d)
        return B.message_counts(_pairs(g), B.hash_parts(g.vertices, K), 4)

    return run


_add("msg_counts", _counts(G.cobuy), Q.query(COBUY, _PARTS, _COUNTS, last=_COUNTS_OUT))
_add("m_comm", _counts(G.bipartite), Q.query(Q.BIPARTITE, _PARTS, _COUNTS, last=_COUNTS_OUT))
_ORD = "r_ AS (SELECT e.dst AS vid, x.dim, x.val AS v, row_number() OVER (PARTITION BY e.dst, x.dim ORDER BY e.src DESC) - 1 AS k FROM e_ e JOIN x_ x ON x.vid = e.src),\na_ AS (SELECT vid, dim, sum(v * pow(0.5, k)) AS val FROM r_ GROUP BY 1, 2)"
_add("batch_messages", lambda s, d: (lambda g: V.long_form(B.fold_batched(_pairs(g), g.features, B.hash_parts(g.vertices, K), 4)))(G.cobuy(s, d)), Q.query(COBUY, _ORD, last=Q.out("a_")))

# ------------------------------------------------------------------ baselines

_add("base_spmm", lambda s, d: (lambda g: Bl.spmm(g, g.features).select("vid", F.col("dim").cast("long").alias("dim"), (F.round("val", 4) + F.lit(0.0)).alias("val")))(G.cobuy(s, d)), _SUM)
_CONV = Q.query(COBUY, Q.fold("a_"), Q.add("m_", "x_", "a_"), Q.dense("y_", "m_", 4, 1), last=Q.out("y_"))
for fused in (False, True):
    _add("base_edge_stage" + ("_fused" if fused else ""), (lambda f: lambda s, d: (lambda g: V.long_form(Bl.edge_stage(g, g.features, V.weights(1, 4, 4), 4, f)))(G.cobuy(s, d)))(fused), _CONV)
_CLOSE = f"""c0_ AS (SELECT {md5n('vid', chr(39) + 'batch' + chr(39), '42')} % 4 AS batch, vid FROM v_),
c1_ AS (SELECT batch, vid FROM c0_ UNION SELECT batch, src FROM c0_ JOIN e_ ON dst = vid), c2_ AS (SELECT batch, vid FROM c1_ UNION SELECT batch, src FROM c1_ JOIN e_ ON dst = vid),
sz_ AS (SELECT batch, n_vertices, coalesce(n_edges, 0) AS n_edges FROM (SELECT batch, count(*) AS n_vertices FROM c2_ GROUP BY 1) LEFT JOIN (SELECT a.batch, count(*) AS n_edges FROM e_ JOIN c2_ a ON a.vid = src JOIN c2_ b ON b.vid = dst AND b.batch = a.batch GROUP BY 1) USING (batch))"""
_add("base_minibatch", lambda s, d: Bl.closure_sizes(G.shop_thin(s, d), 4), Q.query(THIN, _CLOSE, last="SELECT batch, n_vertices, n_edges FROM sz_"))
_conv_step = lambda x, y, k: ",\n".join((Q.fold(f"a{k}_", x=x), Q.add(f"m{k}_", x, f"a{k}_"), Q.dense(y, f"m{k}_", 4, k)))
_add("base_minibatch_forward", lambda s, d: (lambda g: V.long_form(Bl.minibatch_forward(g, g.features, V.weights(1, 4, 4), V.weights(2, 4, 4), 4)))(G.shop_thin(s, d, staged=True)), Q.query(THIN, _conv_step("x_", "y1_", 1), _conv_step("y1_", "y2_", 2), last=Q.out("y2_")))


def _sampling(s, d):
    """Sampled neighbours, stored messages, then the fold: the distributed sampler's way."""
    g = G.shop_thin(s, d)
    a = fold_hierarchy(S.select_sampled(g, 4), g.features, (Fo.SUM,), 4, "scatter_only")
    return V.long_form(update(g.features, a, V.weights(1, 4, 4), "add"))


_SAMPLE = f"sm_ AS (SELECT root, leaf FROM (SELECT dst AS root, src AS leaf, row_number() OVER (PARTITION BY dst ORDER BY {md5n('dst', 'src', '0', '42')}, src) AS r FROM e_) WHERE r <= 4)"
_add("base_sampling_engine", _sampling, Q.query(THIN, _SAMPLE, "a_ AS (SELECT root AS vid, dim, sum(val) AS val FROM sm_ JOIN x_ ON vid = leaf GROUP BY 1, 2)", Q.add("m_", "x_", "a_"), Q.dense("y_", "m_", 4, 1), last=Q.out("y_")))
_EXP = Q.walks(20, 3, 99) + ",\nex_ AS (SELECT root, leaf, n, n / sum(n) OVER (PARTITION BY root) AS imp FROM (SELECT root, vid AS leaf, count(*) AS n FROM (SELECT root, vid FROM s1_ UNION ALL SELECT root, vid FROM s2_ UNION ALL SELECT root, vid FROM s3_) WHERE vid <> root GROUP BY 1, 2))"
_add("base_expanded_walk", lambda s, d: Bl.expand_walks(G.shop_thin(s, d)).select("root", "leaf", F.round("importance", 6).alias("importance")), Q.query(THIN, _EXP, last="SELECT root, leaf, round(imp, 6) AS importance FROM ex_"))
_KEY = f"(-ln(({md5n('root', 'leaf', '0', '42')} + 0.5) / 4294967296.0) / imp)"
_add(
    "base_expanded_draw",
    lambda s, d: Bl.draw_weighted(Bl.expand_walks(G.shop_thin(s, d)), 10).records.select("root", F.get("leaves", F.lit(0)).alias("leaf")),
    Q.query(THIN, _EXP, last=f"SELECT root, leaf FROM (SELECT root, leaf, row_number() OVER (PARTITION BY root ORDER BY {_KEY}, leaf) AS r FROM ex_) WHERE r <= 10"),
)
_add("base_expanded_meta", lambda s, d: (lambda g: V.long_form(Bl.metapath_as_passes(S.select_metapaths(g), g.features, 4)))(G.shop_thin(s, d)), Q.query(THIN, Q.metapaths(), Q.metapath_fold("a_"), last=Q.out("a_")))
_add("base_walk_as_stages", lambda s, d: Bl.walk_by_stages(G.shop_thin(s, d), 3, 3), Q.query(THIN, Q.walks(3, 3), last=" UNION ALL ".join(f"SELECT root, walk, CAST({h} AS BIGINT) AS step, vid FROM s{h}_" for h in range(4))))
_add(
    "base_walk_tokens", lambda s, d: Bl.token_messages(G.shop_thin(s, d), 3, 3),
    Q.query(THIN, Q.walks(3, 3), last=" UNION ALL ".join(f"SELECT CAST({h + 1} AS BIGINT) AS step, CAST(sum(len(nb)) AS BIGINT) AS tokens, count(*) AS moves FROM s{h}_ JOIN adj_ ON src = vid" for h in range(3))),
)


def _selector_swap(s, d):
    """The edge-stage fold behind our walk selector, and behind walks by stages: the same records, so the same sums."""
    g = G.shop_thin(s, d)
    h = S.select_walks(g)
    pairs = h.records.select(F.get("leaves", F.lit(0)).alias("src"), F.col("root").alias("dst"))
    rows = stage(pairs.join(g.features.withColumnRenamed("vid", "src"), "src"), "messages")
    return V.long_form(Fo.fold_groups(rows.withColumnRenamed("dst", "vid"), ["vid"], Fo.SUM, 4))


_add("base_selector_swap", _selector_swap, Q.query(THIN, Q.walks(10, 3), Q.visits(3, 10), "a_ AS (SELECT root AS vid, dim, sum(val) AS val FROM top_ JOIN x_ ON vid = leaf GROUP BY 1, 2)", last=Q.out("a_")))

# ------------------------------------------------------------------ measures

_STATS = "SELECT (SELECT count(*) FROM v_) AS n_vertices, CAST(sum(n) AS BIGINT) AS n_edges, max(n) AS max_degree, round(sum(n) / (SELECT count(*) FROM v_), 4) AS mean_degree, CAST(4 AS BIGINT) AS width FROM (SELECT dst, count(*) AS n FROM e_ GROUP BY 1)"
for name in ("shop_thin", "cobuy", "bipartite", "nation_trade"):
    _add(f"m_graph_stats_{name}", (lambda b: lambda s, d: M.graph_stats(b(s, d)))(getattr(G, name)), Q.query(Q.GRAPHS[name], last=_STATS))
_add("m_messages", lambda s, d: (lambda g: M.message_volume(S.select_direct(g), g, 4))(G.cobuy(s, d)), Q.query(COBUY, last="SELECT count(*) AS messages, count(*) * 4 AS vals, round(count(*) / (SELECT count(*) FROM v_), 4) AS ratio FROM e_"))
_add("m_messages_metapath", lambda s, d: (lambda g: M.message_volume(S.select_metapaths(g), g, 4))(G.shop_thin(s, d)), Q.query(THIN, Q.metapaths(), last="SELECT count(*) * 3 AS messages, count(*) * 12 AS vals, round(count(*) * 3 / (SELECT count(*) FROM v_), 4) AS ratio FROM i_"))


def _mem(s, d):
    from hopfold.operators.hierarchy import hierarchy_size

    g = G.shop_thin(s, d)
    out = None
    for name, h in (("conv_sum", S.select_direct(g)), ("walk_importance", S.select_walks(g)), ("metapath", S.select_metapaths(g))):
        part = hierarchy_size(h, g).where("layout = 'compact'").select(F.lit(name).alias("model"), "elements", "graph_elements", "ratio")
        out = part if out is None else out.unionByName(part)
    return out


_MEM = """SELECT model, el AS elements, ge AS graph_elements, round(el / ge, 4) AS ratio FROM (SELECT model, CAST(CASE WHEN model = 'metapath' THEN (n * 3 + V + 1) + (R * 6 + 1) + 7 ELSE n + V + 1 END AS BIGINT) AS el, CAST(E + V + 1 AS BIGINT) AS ge FROM
(SELECT 'conv_sum' AS model, (SELECT count(*) FROM e_) AS n, 0 AS R UNION ALL SELECT 'walk_importance', (SELECT count(*) FROM top_), 0 UNION ALL SELECT 'metapath', (SELECT count(*) FROM i_), (SELECT count(DISTINCT root) FROM i_)), (SELECT count(*) AS V FROM v_), (SELECT count(*) AS E FROM e_))"""
_add("m_hier_mem", _mem, Q.query(THIN, Q.metapaths(), Q.walks(10, 3), Q.visits(3, 10), last=_MEM))


def _bal_measure(s, d):
    _, h, p = _cost_parts(s, d)
    f = B.balance_factor(B.static_cost(B.cost_metrics(h, 4)), p)
    return f.agg(F.round(F.max("factor"), 4).alias("worst"), F.round(F.var_pop("cost"), 1).alias("variance"))


_add("m_balance", _bal_measure, Q.query(THIN, Q.metapaths(), _COST, _PARTS, _PC, last="SELECT round(max(cost) / avg(cost), 4) AS worst, round(var_pop(cost), 1) AS variance FROM pc_"))
_add("m_cut", _cut, ORACLES["plan_cut"])
_add("m_redundancy", lambda s, d: (lambda g: M.closure_redundancy(Bl.closure_sizes(g, 4), g))(G.shop_thin(s, d)), Q.query(THIN, _CLOSE, last="SELECT round(sum(n_vertices) / (SELECT count(*) FROM v_), 4) AS vertex_ratio, round(sum(n_edges) / (SELECT count(*) FROM e_), 4) AS edge_ratio FROM sz_"))


def _accuracy(s, d):
    from hopfold.operators.update import dense
    from hopfold.plans.train import predict

    x = G.embedding_vectors(s, d)
    return M.classification_report(predict(dense(x, V.weights(1, 64, 10), "identity")), x.select("vid", "label"))


_EMB = "m_ AS (SELECT CAST(vec_id AS BIGINT) AS vid, d AS dim, CAST(embedding[d + 1] AS DOUBLE) AS val, CAST(label AS BIGINT) AS label FROM embeddings, range(64) t(d))"
_add(
    "m_accuracy", _accuracy,
    Q.query(_EMB, Q.dense("z_", "m_", 10, 1, "identity"), "lb_ AS (SELECT DISTINCT vid, label FROM m_)", "pr_ AS (SELECT vid, arg_max(dim, val) AS cls, any_value(label) AS label FROM z_ JOIN lb_ USING (vid) GROUP BY 1)",
            "f_ AS (SELECT c, 2.0 * sum(tp) / (sum(p) + sum(t)) AS f1 FROM (SELECT cls AS c, CASE WHEN cls = label THEN 1 ELSE 0 END AS tp, 1 AS p, 0 AS t FROM pr_ UNION ALL SELECT label, 0, 0, 1 FROM pr_) GROUP BY 1)",
            last="SELECT count(*) AS n, round(avg(CASE WHEN cls = label THEN 1.0 ELSE 0.0 END), 4) AS accuracy, (SELECT round(avg(f1), 4) FROM f_) AS macro_f1 FROM pr_"),
)


def _overlap(n):
    def run(s, d):
        g = G.shop_thin(s, d)
        return M.topk_overlap(S.select_walks(g), Bl.draw_weighted(Bl.expand_walks(g, n), 10), 10)

    return run


_OV = "SELECT count(*) AS roots, round(sum(n) / (count(*) * 10), 4) AS overlap FROM (SELECT t.root, count(w.leaf) AS n FROM top_ t LEFT JOIN w_ w ON w.root = t.root AND w.leaf = t.leaf GROUP BY 1)"
_add(
    "m_overlap", _overlap(20),
    Q.query(THIN, Q.walks(10, 3), Q.visits(3, 10), "w_ AS (SELECT root, leaf FROM (SELECT root, leaf, row_number() OVER (PARTITION BY root ORDER BY " + _KEY + ", leaf) AS r FROM ex_) WHERE r <= 10)", last=_OV)
    .replace("w_ AS (SELECT root, leaf FROM (SELECT", _EXP.replace("adj_ AS", "adj2_ AS").replace("JOIN adj_", "JOIN adj2_").replace("s0_", "u0_").replace("s1_", "u1_").replace("s2_", "u2_").replace("s3_", "u3_") + ",\nw_ AS (SELECT root, leaf FROM (SELECT", 1),
)
_add("m_overlap_200", _overlap(200))


def _sizes(s, d):
    g = G.shop_thin(s, d)
    out = None
    for name, h in (("conv_sum", S.select_direct(g)), ("walk_importance", S.select_walks(g)), ("metapath", S.select_metapaths(g))):
        part = M.nbr_sizes(h).select(F.lit(name).alias("model"), "*")
        out = part if out is None else out.unionByName(part)
    return out


_add("m_nbr_size", _sizes, Q.query(THIN, Q.metapaths(), Q.walks(10, 3), Q.visits(3, 10), last=" UNION ALL ".join(f"SELECT '{m}' AS model, count(DISTINCT {r}) AS roots, count(*) AS records, round(count(*) / count(DISTINCT {r}), 4) AS mean_records FROM {t}" for m, r, t in (("conv_sum", "dst", "e_"), ("walk_importance", "root", "top_"), ("metapath", "root", "i_")))))


def _stages(s, d):
    """Share of each stage of a walk layer in one run, as whole seconds times: times differ, names do not."""
    g = G.shop_thin(s, d)
    p = L.walk_importance(4, 4)
    log: list[tuple[str, float]] = []
    x = stage(g.features, "x")
    with M.stage_timer(log, "select"):
        h = S.DependencyHierarchy(stage(p.select(g, 0).records, "records"), flat=True, leaves_per_record=1)
    with M.stage_timer(log, "fold"):
        a = stage(fold_hierarchy(h, x, p.folds, 4), "folded")
    with M.stage_timer(log, "update"):
        M.run_all(update(x, a, V.weights(1, 8, 4), "concat"))
    total = sum(t for _, t in log)
    return s.createDataFrame([(n, float(t), float(t / total)) for n, t in log], "stage string, seconds double, share double")


_add("m_stage_breakdown", _stages)
