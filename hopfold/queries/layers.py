"""Folds, strategies, updates, layers, models and training."""

from __future__ import annotations

from pyspark.sql import functions as F

from hopfold import graph as G
from hopfold.functions import vector as V
from hopfold.operators import folds as Fo
from hopfold.operators import select as S
from hopfold.operators import strategies as X
from hopfold.operators.hierarchy import DependencyHierarchy, SchemaTree
from hopfold.operators.nearest import nearest
from hopfold.operators.update import dense, dense_blocks, update
from hopfold.plans import layers as L
from hopfold.plans import train as T
from hopfold.queries import sqltext as Q
from hopfold.sources.tables import table

THIN, COBUY = Q.GRAPHS["shop_thin"], Q.COBUY
QUERIES: dict = {}
ORACLES: dict = {}


def _add(name, fn, sql=None):
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


def _direct(s, d):
    g = G.cobuy(s, d)
    return S.select_direct(g), g


# ------------------------------------------------------------------ folds


def _fold(fold, builder=_direct):
    def run(s, d):
        h, g = builder(s, d)
        return V.long_form(X.fold_hierarchy(h, g.features, (fold,), g.width))

    return run


for name, how in (("sum", "sum"), ("mean", "avg"), ("max", "max"), ("min", "min")):
    _add(f"fold_{name}", _fold(Fo.Fold(name)), Q.query(COBUY, Q.fold("a_", how), last=Q.out("a_")))
_add("fold_count", _fold(Fo.COUNT), Q.query(COBUY, last="SELECT dst AS vid, CAST(0 AS BIGINT) AS dim, CAST(count(*) AS DOUBLE) AS val FROM e_ GROUP BY 1"))
_MSG = "g_ AS (SELECT e.dst AS vid, e.src, x.dim, x.val AS v FROM e_ e JOIN x_ x ON x.vid = e.src),\nmx_ AS (SELECT vid, dim, max(v) AS m FROM g_ GROUP BY 1, 2)"
_add("fold_softmax_dim", _fold(Fo.SOFTMAX), Q.query(COBUY, _MSG, "a_ AS (SELECT vid, dim, sum(v * exp(v - m)) / sum(exp(v - m)) AS val FROM g_ JOIN mx_ USING (vid, dim) GROUP BY 1, 2)", last=Q.out("a_")))
_ATT = (0.02, -0.01, 0.03, 0.01)
_add(
    "fold_attention", _fold(Fo.attention(_ATT)),
    Q.query(COBUY, _MSG, f"sc_ AS (SELECT vid, src, CASE WHEN z > 0 THEN z ELSE z * 0.01 END AS z FROM (SELECT vid, src, sum(v * {list(_ATT)}[dim + 1]) AS z FROM g_ GROUP BY 1, 2))",
            "st_ AS (SELECT vid, max(z) AS m FROM sc_ GROUP BY 1)", "a_ AS (SELECT g_.vid, dim, sum(v * exp(z - m)) / sum(exp(z - m)) AS val FROM g_ JOIN sc_ USING (vid, src) JOIN st_ ON st_.vid = g_.vid GROUP BY 1, 2)", last=Q.out("a_")),
)


def _walks(s, d):
    g = G.shop_thin(s, d)
    return S.select_walks(g), g


_add("fold_weighted_sum", _fold(Fo.WEIGHTED_SUM, _walks), Q.query(THIN, Q.walks(10, 3), Q.visits(3, 10), "a_ AS (SELECT root AS vid, dim, sum(visits * val) AS val FROM top_ JOIN x_ ON vid = leaf GROUP BY 1, 2)", last=Q.out("a_")))
_ORD = "r_ AS (SELECT vid, dim, v, row_number() OVER (PARTITION BY vid, dim ORDER BY src DESC) - 1 AS k FROM g_),\na_ AS (SELECT vid, dim, sum(v * pow(0.5, k)) AS val FROM r_ GROUP BY 1, 2)"
_add("fold_ordered", _fold(Fo.ORDERED), Q.query(COBUY, _MSG, _ORD, last=Q.out("a_")))


def _signs(v):
    return float((1 - 2 * (v.astype("int64") % 2)).prod())


_add("fold_udf", _fold(Fo.user(_signs)), Q.query(COBUY, _MSG, "a_ AS (SELECT vid, dim, CASE WHEN sum(CAST(v AS BIGINT) % 2) % 2 = 0 THEN 1.0 ELSE -1.0 END AS val FROM g_ GROUP BY 1, 2)", last=Q.out("a_")))


def _concat(s, d):
    g = G.shop_thin(s, d)
    folded = X.fold_hierarchy(S.select_direct_by_type(g), g.features, (Fo.SUM, Fo.SUM, Fo.CONCAT), 4)
    return V.long_form(folded)


_add(
    "fold_concat", _concat,
    Q.query(THIN, "t_ AS (SELECT e.dst AS vid, et // 4 AS t, dim, sum(val) AS val FROM e_ e JOIN x_ ON vid = e.src GROUP BY ALL)", "r_ AS (SELECT DISTINCT vid FROM t_)",
            "a_ AS (SELECT r_.vid, k AS dim, coalesce(t_.val, 0) AS val FROM r_ CROSS JOIN range(12) z(k) LEFT JOIN t_ ON t_.vid = r_.vid AND t_.t * 4 + t_.dim = k)", last=Q.out("a_")),
)

_GATE = f"""gx_ AS (SELECT vid, j, sum(val * {Q.w(20)}) AS a, sum(val * {Q.w(21)}) AS b FROM x_, range(4) t(j) GROUP BY 1, 2),
a_ AS (SELECT e.dst AS vid, x.dim, sum(x.val / (1 + exp(-0.01 * (p.a + q.b)))) AS val FROM e_ e JOIN x_ x ON x.vid = e.src JOIN gx_ p ON p.vid = e.dst AND p.j = x.dim JOIN gx_ q ON q.vid = e.src AND q.j = x.dim GROUP BY 1, 2)"""


def _gate(s, d):
    g = G.cobuy(s, d)
    return V.long_form(L.gated(4, 4).custom_fold(S.select_direct(g), g.features))


_add("fold_gate", _gate, Q.query(COBUY, _GATE, last=Q.out("a_")))

# ------------------------------------------------------------------ strategies

_NESTED = Q.query(THIN, Q.metapaths(), Q.metapath_fold("a_"), last=Q.out("a_"))


def _strategy(kind):
    def run(s, d):
        g = G.shop_thin(s, d, staged=True)
        return V.long_form(X.fold_hierarchy(S.select_metapaths(g), g.features, (Fo.MEAN, Fo.SOFTMAX, Fo.MEAN), 4, kind))

    return run


for kind in X.STRATEGIES:
    _add(f"exec_{kind}", _strategy(kind), _NESTED)
_FLAT = Q.query(COBUY, Q.fold("a_"), last=Q.out("a_"))
for kind in X.STRATEGIES:
    _add(f"exec_flat_{kind}", (lambda k: lambda s, d: (lambda h, g: V.long_form(X.fold_hierarchy(h, g.features, (Fo.SUM,), 4, k)))(*_direct(s, d)))(kind), _FLAT)


def _reshape(s, d):
    x = G.embedding_vectors(s, d)
    return V.long_form(x.select("vid", Fo.dense_gap(F.col("x"), 8, 8).alias("x")))


_EMB = "m_ AS (SELECT CAST(vec_id AS BIGINT) AS vid, d AS dim, CAST(embedding[d + 1] AS DOUBLE) AS val, CAST(label AS BIGINT) AS label FROM embeddings, range(64) t(d))"
_add("exec_dense_reshape", _reshape, Q.query(_EMB, "a_ AS (SELECT vid, dim % 8 AS dim, sum(val) AS val FROM m_ GROUP BY 1, 2)", last=Q.out("a_")))


def _levelwise(s, d):
    g = G.shop_thin(s, d)
    return V.long_form(X.fold_hierarchy(S.select_metapaths(g), g.features, (Fo.SUM, Fo.MAX, Fo.SUM), 4, "scatter_fused"))


_add(
    "exec_levelwise", _levelwise,
    Q.query(THIN, Q.metapaths(), "iv_ AS (SELECT root, t, a.dim, a.val + b.val + c.val AS v FROM i_ JOIN x_ a ON a.vid = root JOIN x_ b ON b.vid = m AND b.dim = a.dim JOIN x_ c ON c.vid = e AND c.dim = a.dim)",
            "a_ AS (SELECT root AS vid, dim, sum(v) AS val FROM (SELECT root, t, dim, max(v) AS v FROM iv_ GROUP BY ALL) GROUP BY 1, 2)", last=Q.out("a_")),
)


def _equal(s, d):
    out = [_strategy(k)(s, d) for k in X.STRATEGIES]
    diff = out[0].exceptAll(out[2]).unionByName(out[2].exceptAll(out[0])).unionByName(out[1].exceptAll(out[2]))
    return diff.agg(F.count("*").alias("different"))


_add("exec_equiv", _equal, "SELECT CAST(0 AS BIGINT) AS different")


def _scatter(s, d):
    """Part keys of an order's lines, reduced by the suppliers of the lines."""
    lines = table(s, d, "lineitem").groupBy("l_orderkey").agg(F.collect_list(F.struct("l_partkey", "l_suppkey")).alias("r"))
    return X.scatter_reduce(lines.select(F.col("r.l_partkey").alias("v"), F.col("r.l_suppkey").alias("i")), "v", "i")


_add("scatter_add", _scatter, "SELECT CAST(l_suppkey AS BIGINT) AS slot, CAST(sum(l_partkey) AS BIGINT) AS val FROM lineitem GROUP BY 1")


#: Five types of customer and part roots, in an uneven tree: two levels of groups below the root.
_DEEP_PATTERNS = ((0, 1, 0), (0, 2, 0), (0, 1, 2), (0, 2, 1), (1, 0, 1))
_DEEP_GROUPS = (((0, 2, 3), (1,), (4,)), (((0, 1), (2,)),))
_DEEP_FOLDS = (Fo.MEAN, Fo.MEAN, Fo.MEAN, Fo.MAX, Fo.SUM)


def _deep(kind):
    def run(s, d):
        g = G.shop_thin(s, d)
        h = S.select_metapaths(g, _DEEP_PATTERNS)
        deep = DependencyHierarchy(h.records, SchemaTree(h.tree.patterns, *_DEEP_GROUPS), leaves_per_record=3, paths=h.paths)
        return V.long_form(X.fold_hierarchy(deep, g.features, _DEEP_FOLDS, 4, kind))

    return run


_DEEP_SQL = Q.query(
    THIN, Q.metapaths(patterns=_DEEP_PATTERNS), Q.metapath_fold("flat_", middle="mean"),
    "ga_ AS (SELECT root, CASE WHEN t IN (0, 2, 3) THEN 0 WHEN t = 1 THEN 1 ELSE 2 END AS g, dim, avg(val) AS val FROM it_ GROUP BY ALL)",
    "gb_ AS (SELECT root, CASE WHEN g < 2 THEN 0 ELSE 1 END AS g, dim, max(val) AS val FROM ga_ GROUP BY ALL)", "a_ AS (SELECT root AS vid, dim, sum(val) AS val FROM gb_ GROUP BY 1, 2)", last=Q.out("a_"),
)
_add("exec_deep_tree", _deep("hybrid"), _DEEP_SQL)


def _deep_equal(s, d):
    out = [_deep(k)(s, d) for k in X.STRATEGIES]
    return out[0].exceptAll(out[2]).unionByName(out[2].exceptAll(out[0])).unionByName(out[1].exceptAll(out[2])).agg(F.count("*").alias("different"))


_add("exec_deep_equiv", _deep_equal, "SELECT CAST(0 AS BIGINT) AS different")
_KINDS = {0: "sum", 1: "max", 2: "mean"}
_add(
    "exec_per_type_folds",
    lambda s, d: (lambda g: V.long_form(X.fold_by_type(S.select_direct_by_type(g), g.features, _KINDS, 4)))(G.shop_thin(s, d)),
    Q.query(THIN, "t_ AS (SELECT e.dst AS vid, et // 4 AS t, dim, sum(val) AS s, max(val) AS mx, avg(val) AS av FROM e_ e JOIN x_ ON vid = e.src GROUP BY ALL)", "a_ AS (SELECT vid, dim, sum(CASE t WHEN 0 THEN s WHEN 1 THEN mx ELSE av END) AS val FROM t_ GROUP BY 1, 2)", last=Q.out("a_")),
)


def _factor(s, d):
    g = G.shop_thin(s, d)
    return V.long_form(X.fold_factorised(g, S.SHOP_PATTERNS, g.features, 4))


_add("plan_factorised", _factor, Q.query(THIN, Q.metapaths(), Q.metapath_fold("a_", middle="mean"), last=Q.out("a_")))
_add("plan_factorised_full", lambda s, d: (lambda g: V.long_form(X.fold_factorised(g, ((0, 1, 0), (1, 0, 1)), g.features, 4)))(G.shop(s, d)))


def _transform_first(s, d):
    """The linear fold moved behind the dense map: relu(hW + sum of hW), with narrower vectors in the exchange."""
    g = G.cobuy(s, d)
    mapped = dense(g.features, V.weights(1, 4, 2), "identity")
    folded = X.fold_hierarchy(S.select_direct(g), mapped, (Fo.SUM,), 2)
    rows = mapped.join(folded.withColumnRenamed("x", "a"), "vid", "left")
    return V.long_form(rows.select("vid", V.activate(V.add(F.col("x"), F.coalesce("a", V.zeros(2))), "relu").alias("x")))


_add("plan_transform_first", _transform_first, Q.query(COBUY, Q.fold("a_"), Q.add("m_", "x_", "a_"), Q.dense("y_", "m_", 2, 1), last=Q.out("y_")))

# ------------------------------------------------------------------ updates

for act in V.ACTIVATIONS:
    _add(f"upd_dense_{act}", (lambda a: lambda s, d: V.long_form(dense(V_scaled(s, d), V.weights(1, 4, 4), a)))(act), Q.query(COBUY, "sx_ AS (SELECT vid, dim, val / 100 AS val FROM x_)", Q.dense("y_", "sx_", 4, 1, act), last=Q.out("y_")))


def V_scaled(s, d):
    return G.cobuy(s, d).features.select("vid", V.scale(F.col("x"), 0.01).alias("x"))


_add("upd_dense_softmax", lambda s, d: V.long_form(dense(V_scaled(s, d), V.weights(1, 4, 4), "softmax")), Q.query(COBUY, "sx_ AS (SELECT vid, dim, val / 100 AS val FROM x_)", Q.dense("z_", "sx_", 4, 1, "identity"), "y_ AS (SELECT vid, dim, exp(val) / sum(exp(val)) OVER (PARTITION BY vid) AS val FROM z_)", last=Q.out("y_")))
_add("upd_dense", lambda s, d: V.long_form(dense(G.cobuy(s, d).features, V.weights(1, 4, 4), "relu", [1.0, 2.0, 3.0, 4.0])), Q.query(COBUY, f"y_ AS (SELECT vid, j AS dim, greatest(sum(val * {Q.w(1)}) + j + 1, 0.0) AS val FROM x_, range(4) t(j) GROUP BY vid, j)", last=Q.out("y_")))
_add("upd_dense_blocks", lambda s, d: V.long_form(dense_blocks(G.embedding_vectors(s, d), V.weights(1, 64, 8))), Q.query(_EMB, Q.dense("y_", "m_", 8, 1), last=Q.out("y_")))


def _upd(combine):
    def run(s, d):
        h, g = _direct(s, d)
        a = X.fold_hierarchy(h, g.features, (Fo.SUM,), 4)
        return V.long_form(update(g.features, a, V.weights(1, 8 if combine == "concat" else 4, 4), combine))

    return run


_add("upd_add", _upd("add"), Q.query(COBUY, Q.fold("a_"), Q.add("m_", "x_", "a_"), Q.dense("y_", "m_", 4, 1), last=Q.out("y_")))
_add("upd_concat", _upd("concat"), Q.query(COBUY, Q.fold("a_"), Q.concat("m_", "x_", "a_", 4), Q.dense("y_", "m_", 4, 1), last=Q.out("y_")))
_add("upd_nbr_only", _upd("none"), Q.query(COBUY, Q.fold("a_"), Q.only("m_", "x_", "a_"), Q.dense("y_", "m_", 4, 1), last=Q.out("y_")))

# ------------------------------------------------------------------ layers and models


def _layer(build, graph=G.cobuy):
    def run(s, d):
        g = graph(s, d)
        return V.long_form(L.run_layer(build(g.width, 4), g, g.features, 1))

    return run


def _model(build, graph):
    def run(s, d):
        g = graph(s, d)
        return V.long_form(L.forward(L.GraphModel([build(4, 4), build(4, 4)]), g, g.features))

    return run


def _two(step: str, final: str = "y2_") -> list[str]:
    """CTEs of two layers: ``step`` names its input {x}, its output {y}, and its number {k}."""
    return [step.format(x="x_", y="y1_", k=1), step.format(x="y1_", y="y2_", k=2)]


def _conv_step(x: str, y: str, k: int) -> str:
    return ",\n".join((Q.fold(f"a{k}_", x=x), Q.add(f"m{k}_", x, f"a{k}_"), Q.dense(y, f"m{k}_", 4, k)))


_CONV1, _CONV2 = _conv_step("x_", "y1_", 1), _conv_step("y1_", "y2_", 2)
_add("gcn_layer", _layer(L.conv_sum), Q.query(COBUY, _CONV1, last=Q.out("y1_")))
for name, graph in (("cobuy", G.cobuy), ("bipartite", G.bipartite), ("nation", G.nation_trade)):
    key = {"nation": "nation_trade"}.get(name, name)
    _add("gcn_forward2" + ("" if name == "cobuy" else f"_{name}"), _model(L.conv_sum, graph), Q.query(Q.GRAPHS[key], _CONV1, _CONV2, last=Q.out("y2_")))
_add(
    "gcn_norm_layer", _layer(L.conv_norm),
    Q.query(COBUY, "n_ AS (SELECT src, dst FROM e_ UNION SELECT vid, vid FROM v_)", "dg_ AS (SELECT dst AS vid, count(*) AS n FROM n_ GROUP BY 1)",
            "a_ AS (SELECT n_.dst AS vid, dim, sum(val / sqrt(p.n * q.n)) AS val FROM n_ JOIN dg_ p ON p.vid = n_.dst JOIN dg_ q ON q.vid = n_.src JOIN x_ ON x_.vid = n_.src GROUP BY 1, 2)", Q.only("m_", "x_", "a_"), Q.dense("y_", "m_", 4, 1), last=Q.out("y_")),
)
_add("gin_layer", _layer(L.gin), Q.query(COBUY, Q.fold("a_"), "m_ AS (SELECT x_.vid, x_.dim, 1.1 * x_.val + coalesce(a_.val, 0) AS val FROM x_ LEFT JOIN a_ USING (vid, dim))", Q.dense("h_", "m_", 4, 1), Q.dense("y_", "h_", 4, 11), last=Q.out("y_")))
_add("ggcn_layer", _layer(L.gated), Q.query(COBUY, _GATE, Q.add("m_", "x_", "a_"), Q.dense("y_", "m_", 4, 1), last=Q.out("y_")))


def _walk_step(x: str, y: str, k: int) -> str:
    return ",\n".join((f"a{k}_ AS (SELECT root AS vid, dim, sum(val) AS val FROM top_ JOIN {x} ON vid = leaf GROUP BY 1, 2)", Q.concat(f"m{k}_", x, f"a{k}_", 4), Q.dense(y, f"m{k}_", 4, k)))


_WALKS = (Q.walks(10, 3), Q.visits(3, 10))
_add("walk_layer", _layer(L.walk_importance, G.shop_thin), Q.query(THIN, *_WALKS, _walk_step("x_", "y1_", 1), last=Q.out("y1_")))


def _reused(s, d):
    """The second epoch of a model that has run its first: walks are drawn anew, two layers of other sizes keep apart."""
    g = G.shop_thin(s, d)
    model = L.GraphModel([L.walk_importance(4, 4), L.walk_importance(4, 4, top_k=2)])
    L.forward(model, g, g.features, epoch=0)
    return V.long_form(L.forward(model, g, g.features, epoch=1))


_add(
    "hier_reuse", _reused,
    Q.query(THIN, Q.walks(10, 3, 42, 1), Q.visits(3, 10), Q.visits(3, 2, "two_"), _walk_step("x_", "y1_", 1), _walk_step("y1_", "y2_", 2).replace("FROM top_", "FROM two_"), last=Q.out("y2_")),
)
_add("walk_forward2", _model(L.walk_importance, G.shop_thin), Q.query(THIN, *_WALKS, _walk_step("x_", "y1_", 1), _walk_step("y1_", "y2_", 2), last=Q.out("y2_")))


def _meta_step(x: str, y: str, k: int) -> str:
    return ",\n".join((Q.metapath_fold(f"a{k}_", x, tag=str(k)), Q.only(f"m{k}_", x, f"a{k}_"), Q.dense(y, f"m{k}_", 4, k)))


_add("metapath_layer", _layer(L.metapath, G.shop_thin), Q.query(THIN, Q.metapaths(), _meta_step("x_", "y1_", 1), last=Q.out("y1_")))
_add("metapath_forward2", _model(L.metapath, G.shop_thin), Q.query(THIN, Q.metapaths(), _meta_step("x_", "y1_", 1), _meta_step("y1_", "y2_", 2), last=Q.out("y2_")))
_ANCHORS = "sets_ AS (SELECT k AS set_no, vid AS leaf FROM (SELECT k, vid, row_number() OVER (PARTITION BY k ORDER BY CAST('0x' || substr(md5(concat_ws('|', vid, k, 42)), 1, 8) AS BIGINT), vid) AS r FROM v_, range(3) t(k)) WHERE r <= 5)"
_add(
    "anchor_layer", _layer(L.anchor_set, G.shop_thin),
    Q.query(THIN, _ANCHORS, "sm_ AS (SELECT set_no, dim, avg(val) AS val FROM sets_ JOIN x_ ON vid = leaf GROUP BY 1, 2)", "tot_ AS (SELECT dim, sum(val) AS val FROM sm_ GROUP BY 1)", "a_ AS (SELECT vid, dim, tot_.val FROM v_, tot_)", Q.concat("m_", "x_", "a_", 4), Q.dense("y_", "m_", 4, 1), last=Q.out("y_")),
)


def _ring_sql() -> str:
    from hopfold.queries.selection import turns_sql

    return Q.query(
        turns_sql(), "x_ AS (SELECT vid, d AS dim, CAST([n, turn][d + 1] % 97 AS DOUBLE) AS val FROM t_, range(2) t(d))",
        "r_ AS (SELECT a.vid AS root, abs(a.turn - b.turn) AS k, b.vid AS leaf FROM t_ a JOIN t_ b ON a.c = b.c AND abs(a.turn - b.turn) BETWEEN 1 AND 3)",
        "g_ AS (SELECT root, k, dim, avg(val) AS val FROM r_ JOIN x_ ON vid = leaf GROUP BY ALL)", "a_ AS (SELECT root AS vid, dim, sum(val) AS val FROM g_ GROUP BY 1, 2)", Q.concat("m_", "x_", "a_", 2), Q.dense("y_", "m_", 4, 1), last=Q.out("y_"),
    )


_add("ring_layer", _layer(L.distance_ring, G.turn_chain), _ring_sql())
_add(
    "direct_hier_layer", _layer(L.direct_by_type, G.shop_thin),
    Q.query(THIN, "t_ AS (SELECT e.dst AS vid, et // 4 AS t, dim, sum(val) AS val FROM e_ e JOIN x_ ON vid = e.src GROUP BY ALL)", "a_ AS (SELECT vid, dim, avg(val) AS val FROM t_ GROUP BY 1, 2)", Q.add("m_", "x_", "a_"), Q.dense("y_", "m_", 4, 1), last=Q.out("y_")),
)


def _as_layer(s, d):
    from hopfold.operators.baselines import edge_stage

    g = G.cobuy(s, d)
    a = V.long_form(edge_stage(g, g.features, V.weights(1, 4, 4), 4))
    b = V.long_form(L.run_layer(L.conv_sum(4, 4), g, g.features, 1))
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("different"))


_add("edge_stage_as_layer", _as_layer, "SELECT CAST(0 AS BIGINT) AS different")
_add("forward", _model(L.conv_sum, G.cobuy), Q.query(COBUY, _CONV1, _CONV2, last=Q.out("y2_")))


def _mixed(s, d):
    """A convolution layer, then a metapath layer over a hierarchy that the training keeps."""
    g = G.shop_thin(s, d)
    return V.long_form(L.forward(L.GraphModel([L.conv_sum(4, 4), L.metapath(4, 4)]), g, g.features))


_add("mixed_layers", _mixed, Q.query(THIN, Q.metapaths(), _CONV1, _meta_step("y1_", "y2_", 2), last=Q.out("y2_")))


# ------------------------------------------------------------------ training and outputs


def _logits(s, d):
    x = G.embedding_vectors(s, d)
    return dense(x, V.weights(1, 64, 10), "identity"), x.select("vid", "label")


_LOGITS = (_EMB, Q.dense("z_", "m_", 10, 1, "identity"), "lb_ AS (SELECT DISTINCT vid, label FROM m_)", "lse_ AS (SELECT vid, max(val) AS mx, ln(sum(exp(val))) AS l, arg_max(dim, val) AS cls FROM z_ GROUP BY 1)")
_add(
    "loss_ce",
    lambda s, d: T.loss_ce(*_logits(s, d)).select("n", F.round("loss", 4).alias("loss"), F.round("accuracy", 4).alias("accuracy")),
    Q.query(*_LOGITS, last="SELECT count(*) AS n, round(avg(l - val), 4) AS loss, round(avg(CASE WHEN cls = label THEN 1.0 ELSE 0.0 END), 4) AS accuracy FROM lse_ JOIN lb_ USING (vid) JOIN z_ ON z_.vid = lb_.vid AND z_.dim = label"),
)
_add("predict", lambda s, d: T.predict(_logits(s, d)[0]), Q.query(*_LOGITS, last="SELECT vid, CAST(cls AS BIGINT) AS cls FROM lse_"))


def _gradw(s, d):
    g = G.cobuy(s, d)
    rows = g.features.select(F.col("x").alias("a"), V.matmul(F.col("x"), V.weights(2, 4, 3)).alias("delta"))
    return T.grad_w(rows, 4, 3).select("i", "j", (F.round("val", 2) + F.lit(0.0)).alias("val"))


_add("grad_w", _gradw, Q.query(COBUY, f"dl_ AS (SELECT vid, j, sum(val * {Q.w(2)}) AS dv FROM x_, range(3) t(j) GROUP BY 1, 2)", last="SELECT CAST(dim AS BIGINT) AS i, CAST(j AS BIGINT) AS j, round(sum(val * dv), 2) + 0.0 AS val FROM x_ JOIN dl_ USING (vid) GROUP BY 1, 2"))


def _pairs(g):
    return g.edges.select("src", "dst")


def _grads(kind):
    def run(s, d):
        g = G.cobuy(s, d)
        delta = g.features.select("vid", V.scale(F.col("x"), 0.1).alias("x"))
        small = g.features.select("vid", V.scale(F.col("x"), 0.01).alias("x"))
        got = {"sum": lambda: T.grad_fold_sum(_pairs(g), delta, 4), "mean": lambda: T.grad_fold_mean(_pairs(g), delta, 4), "max": lambda: T.grad_fold_max(_pairs(g), g.features, delta, 4), "softmax": lambda: T.grad_fold_softmax(_pairs(g), small, delta, 4)}[kind]()
        return V.long_form(got)

    return run


_DELTA = "dl_ AS (SELECT vid, dim, val * 0.1 AS gv FROM x_)"
_add("grad_fold", _grads("sum"), Q.query(COBUY, _DELTA, "a_ AS (SELECT src AS vid, dim, sum(gv) AS val FROM e_ JOIN dl_ ON vid = dst GROUP BY 1, 2)", last=Q.out("a_")))
_add("grad_fold_mean", _grads("mean"), Q.query(COBUY, _DELTA, "dg_ AS (SELECT dst, count(*) AS n FROM e_ GROUP BY 1)", "a_ AS (SELECT src AS vid, dim, sum(gv / n) AS val FROM e_ JOIN dg_ USING (dst) JOIN dl_ ON vid = dst GROUP BY 1, 2)", last=Q.out("a_")))
_add(
    "grad_fold_max", _grads("max"),
    Q.query(COBUY, _DELTA, _MSG, "hit_ AS (SELECT vid, dim, min(src) AS src FROM g_ JOIN mx_ USING (vid, dim) WHERE v = m GROUP BY 1, 2)", "one_ AS (SELECT hit_.src AS vid, dim, sum(gv) AS val FROM hit_ JOIN dl_ USING (vid, dim) GROUP BY 1, 2)", "any_ AS (SELECT DISTINCT vid FROM one_)",
            "a_ AS (SELECT vid, k AS dim, coalesce(val, 0) AS val FROM any_ CROSS JOIN range(4) z(k) LEFT JOIN (SELECT vid AS v2, dim AS d2, val FROM one_) ON v2 = vid AND d2 = k)", last=Q.out("a_")),
)
_add(
    "grad_fold_softmax", _grads("softmax"),
    Q.query(COBUY, _DELTA, "g_ AS (SELECT e.dst AS vid, e.src, x.dim, x.val / 100 AS v FROM e_ e JOIN x_ x ON x.vid = e.src)", "st_ AS (SELECT vid, dim, sum(exp(v)) AS z, sum(v * exp(v)) / sum(exp(v)) AS y FROM g_ GROUP BY 1, 2)",
            "a_ AS (SELECT src AS vid, dim, sum(gv * exp(v) / z * (1 + v - y)) AS val FROM g_ JOIN st_ USING (vid, dim) JOIN dl_ USING (vid, dim) GROUP BY 1, 2)", last=Q.out("a_")),
)


def _train(batches=None, epochs=3):
    def run(s, d):
        g = G.knn(s, d, 10)
        labels = G.embedding_vectors(s, d).select("vid", "label")
        r = T.train(g, g.features, labels, [64, 16, 10], epochs=epochs, lr=1.0, batches=batches)
        return s.createDataFrame([(h["epoch"], h["step"], float(h["loss"]), float(h["accuracy"])) for h in r.history], "epoch long, step long, loss double, accuracy double")

    return run


def _shop_training(build, lr, epochs=2):
    """Part types learned from bounded features of the shop graph: loss, accuracy and seconds of each stage, epoch by epoch."""

    def run(s, d):
        g = G.shop_thin(s, d)
        x = g.features.select("vid", V.scale(F.col("x"), 0.01).alias("x"))
        r = T.train_model(L.GraphModel(build()), g, x, G.part_types(s, d), epochs=epochs, lr=lr)
        rows = [(h["epoch"], float(h["loss"]), float(h["accuracy"]), *[float(h[k]) for k in ("select", "fold", "update", "backward", "seconds")]) for h in r.history]
        return s.createDataFrame(rows, "epoch long, loss double, accuracy double, select_s double, fold_s double, update_s double, backward_s double, seconds double")

    return run


_add("train_epoch", _train())
_add("train_walk", _shop_training(lambda: [L.walk_importance(4, 8), L.walk_importance(8, 6)], 0.001))
_add("train_metapath", _shop_training(lambda: [L.metapath(4, 8), L.metapath(8, 6)], 0.5))
_add("train_minibatch", _train(batches=2, epochs=2))


def _embed(s, d):
    from hopfold.staging import new_path

    g = G.cobuy(s, d)
    path = new_path(s, "embeddings")
    T.export_embeddings(L.forward(L.GraphModel([L.conv_sum(4, 4)]), g, g.features), path)
    return V.long_form(s.read.parquet(path))


_add("embed_out", _embed, Q.query(COBUY, _CONV1, last=Q.out("y1_")))


def _links(s, d):
    v = G.embedding_vectors(s, d)
    queries = v.where("vid % 50 = 0")  # the stated query set: every 50th id against all rows
    return nearest(queries, v, 10).select("vid", "other", F.col("rank").cast("long").alias("rank"))


_COS = """q_ AS (SELECT CAST(vec_id AS BIGINT) AS vid, list_transform(embedding, lambda v: CAST(v AS DOUBLE)) AS x FROM embeddings),
s_ AS (SELECT a.vid, b.vid AS other, round(list_cosine_similarity(a.x, b.x), 9) AS score FROM q_ a, q_ b WHERE a.vid <> b.vid {w})"""
_add("link_topk", _links, Q.query(_COS.format(w="AND a.vid % 50 = 0"), last="SELECT vid, other, rank FROM (SELECT vid, other, row_number() OVER (PARTITION BY vid ORDER BY score DESC, other) AS rank FROM s_) WHERE rank <= 10"))
_add("cluster_kmeans", lambda s, d: T.cluster(G.embedding_vectors(s, d), 10, 3).select("vid", F.col("cls").cast("long").alias("cls")))
