"""The experiments as queries: epochs of three models, stage shares, strategies, placements, pre-combining, expanded graphs.

Each gives one row for every case with its seconds, and with what can be counted.
Seconds differ from run to run, so there is no SQL; tests check the shape and
the counts. ``bench.py`` prints the same tables, also over 1, 2 and 4 cores.
"""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from hopfold import graph as G
from hopfold.functions import vector as V
from hopfold.operators import balance as B
from hopfold.operators import baselines as Bl
from hopfold.operators import folds as Fo
from hopfold.operators import measures as M
from hopfold.operators import select as S
from hopfold.operators import strategies as X
from hopfold.plans import layers as L
from hopfold.plans import train as T
from hopfold.queries import sqltext as Q
from hopfold.staging import stage

QUERIES: dict = {}
ORACLES: dict = {}
K = 8

#: Two layers of each of the three models, from four features to six classes.
MODELS = {
    "conv_sum": lambda: [L.conv_sum(4, 8), L.conv_sum(8, 6)],
    "walk_importance": lambda: [L.walk_importance(4, 8), L.walk_importance(8, 6)],
    "metapath": lambda: [L.metapath(4, 8), L.metapath(8, 6)],
}
#: Sums over many neighbours take smaller steps than means.
RATES = {"conv_sum": 0.001, "walk_importance": 0.001, "metapath": 0.5}


def _shop(s, d):
    g = G.shop_thin(s, d)
    g = G.PropertyGraph(stage(g.vertices, "vertices"), stage(g.edges, "edges"), stage(g.features.select("vid", V.scale(F.col("x"), 0.01).alias("x")), "features"), 4)
    return g


def _seconds(work) -> float:
    began = time.time()
    work()
    return time.time() - began


def epochs(s, d, n: int = 2):
    """Seconds of every epoch and of its stages, and the share of selection, for three models on one graph."""
    g, labels = _shop(s, d), stage(G.part_types(s, d), "labels")
    rows = []
    for name, build in MODELS.items():
        for h in T.train_model(L.GraphModel(build()), g, g.features, labels, epochs=n, lr=RATES[name]).history:
            rows.append((name, h["epoch"], float(h["loss"]), *[float(h[k]) for k in ("seconds", "select", "fold", "update", "backward")], float(h["select"] / h["seconds"])))
    return s.createDataFrame(rows, "model string, epoch long, loss double, seconds double, select_s double, fold_s double, update_s double, backward_s double, select_share double")


def _held(g):
    """(name, hierarchy, folds) of the first layer of each model, selected and stored."""
    for name, build in MODELS.items():
        p = build()[0]
        h = p.select(g, 0)
        yield name, X.DependencyHierarchy(stage(h.records, "records"), h.tree, h.flat, h.leaves_per_record), p.folds


def strategies(s, d):
    """Seconds of one fold of each model by each strategy, and how many times faster than storing all messages."""
    g = _shop(s, d)
    rows = []
    for name, h, folds in _held(g):
        took = {k: _seconds(lambda k=k, h=h, folds=folds: M.run_all(X.fold_hierarchy(h, g.features, folds, 4, k))) for k in X.STRATEGIES}
        rows += [(name, k, t, took["scatter_only"] / t) for k, t in took.items()]
    return s.createDataFrame(rows, "model string, strategy string, seconds double, times_faster double")


def placements(s, d):
    """Hash, label propagation and the balancer at eight parts: heaviest part over the mean, cut of induced edges, seconds to place."""
    g = _shop(s, d)
    rows = []
    labelled = None
    for name, h, _ in _held(g):
        costs = stage(B.static_cost(B.cost_metrics(h, 4)), "costs")
        induced = stage(B.induced_graph(h), "induced")
        hashed = stage(B.hash_parts(g.vertices, K), "hashed")
        made: dict = {}
        times = {"hash": _seconds(lambda: made.update(hash=stage(B.hash_parts(g.vertices, K), "parts")))}
        if labelled is None:
            times["label_propagation"] = _seconds(lambda: made.update(label_propagation=stage(B.labelprop_parts(g, K), "parts")))
            labelled = made["label_propagation"], times["label_propagation"]
        made["label_propagation"], times["label_propagation"] = labelled
        start = made["label_propagation"]
        times["balancer"] = _seconds(lambda start=start, induced=induced, costs=costs: made.update(balancer=stage(B.rebalance(induced, start, costs)[0], "parts")))
        for kind, parts in made.items():
            factor = B.balance_factor(costs, parts).agg(F.max("factor")).first()[0]
            rows.append((name, kind, float(factor), int(B.cut_edges(induced, parts).first()["cut"]), float(times[kind])))
        del hashed
    return s.createDataFrame(rows, "model string, placement string, factor double, cut long, seconds double")


def precombining(s, d):
    """Vectors between eight hash parts and seconds of the sum over each model's dependencies, combined before sending or not."""
    g = _shop(s, d)
    parts = stage(B.hash_parts(g.vertices, K), "parts")
    rows = []
    for name, h, _ in _held(g):
        pairs = stage(B.induced_graph(h).select(F.col("b").alias("src"), F.col("a").alias("dst")), "pairs")
        counts = {r["kind"]: r["messages"] for r in B.message_counts(pairs, parts, 4).collect()}
        with_ = _seconds(lambda pairs=pairs: M.run_all(B.fold_partial(pairs, g.features, parts, Fo.SUM, 4)))
        without = _seconds(lambda pairs=pairs: M.run_all(B.fold_remote_raw(pairs, g.features, parts, Fo.SUM, 4, K)))
        rows += [(name, "combined", counts["combined"], with_), (name, "raw", counts["raw"], without)]
    return s.createDataFrame(rows, "model string, way string, messages long, seconds double")


def expanded(s, d):
    """Walk and metapath neighbours made before training against made by the engine: seconds before, and of one layer."""
    g = _shop(s, d)
    rows = []
    w = V.weights(1, 8, 4)
    wide = []
    before = _seconds(lambda: wide.append(stage(Bl.expand_walks(g), "expanded")))
    fold = lambda h: L.update(g.features, X.fold_hierarchy(h, g.features, (Fo.SUM,), 4), w, "concat")
    rows.append(("walk_importance", "expanded_graph", before, _seconds(lambda: M.run_all(fold(Bl.draw_weighted(wide[0], 10))))))
    rows.append(("walk_importance", "engine", 0.0, _seconds(lambda: M.run_all(fold(S.select_walks(g))))))
    made = []
    before = _seconds(lambda: made.append(stage(S.select_metapaths(g).records, "records")))
    h = X.DependencyHierarchy(made[0], S.SchemaTree(S.SHOP_PATTERNS), leaves_per_record=3)
    rows.append(("metapath", "expanded_graph", before, _seconds(lambda: M.run_all(Bl.metapath_as_passes(h, g.features, 4)))))
    rows.append(("metapath", "engine", before, _seconds(lambda: M.run_all(X.fold_hierarchy(h, g.features, (Fo.MEAN, Fo.SOFTMAX, Fo.MEAN), 4)))))
    return s.createDataFrame(rows, "model string, way string, before_s double, layer_s double")


def online(s, d):
    """Balancing from measured costs, as one loop: fold part by part and log seconds, fit them by type, move while a part is too heavy."""
    g = _shop(s, d)
    h = next(h for name, h, _ in _held(g) if name == "metapath")
    start = stage(g.vertices.select("vid", F.when(F.col("vid") % 3 == 0, F.lit(0)).otherwise(F.pmod(F.col("vid"), F.lit(K))).cast("long").alias("part")), "parts")
    steps = B.balance_online(h, g.features, start, (Fo.MEAN, Fo.SOFTMAX, Fo.MEAN), 4)
    return s.createDataFrame([(k, float(x.before), float(x.after), x.cut, x.plans, float(x.error)) for k, x in enumerate(steps)], "step long, factor_before double, factor_after double, cut long, plans long, fit_error double")


QUERIES |= {"w_epochs": epochs, "w_strategies": strategies, "w_placements": placements, "w_precombining": precombining, "w_expanded": expanded, "balance_online": online}

# ------------------------------------------------------------------ statistics and hierarchy sizes of all graphs


def graphs(s, d):
    """The built graphs by name."""
    return {"shop": G.shop(s, d), "cobuy": G.cobuy(s, d), "bipartite": G.bipartite(s, d), "nation_trade": G.nation_trade(s, d), "doc_typed": G.doc_typed(s, d), "live": G.live(s, d), "host": G.host(s, d)}


def _code(col: str) -> str:
    return f"CAST('0x' || substr(md5({col}), 1, 12) AS BIGINT)"


DOCS = f"""e1_ AS (SELECT DISTINCT CAST(doc_id AS BIGINT) * 4 AS a, {_code("'s:' || source")} * 4 + 1 AS b, 1 AS et FROM documents WHERE doc_id IS NOT NULL AND source IS NOT NULL UNION
  SELECT DISTINCT CAST(doc_id AS BIGINT) * 4, {_code("'l:' || lang")} * 4 + 2, 2 FROM documents WHERE doc_id IS NOT NULL AND lang IS NOT NULL),
e_ AS (SELECT a AS src, b AS dst, et FROM e1_ UNION ALL SELECT b, a, et * 4 FROM e1_),
v_ AS (SELECT DISTINCT CAST(doc_id AS BIGINT) * 4 AS vid, 0 AS vtype FROM documents WHERE doc_id IS NOT NULL UNION SELECT DISTINCT b, CAST(b % 4 AS INT) FROM e1_)"""
LIVE = f"""e1_ AS (SELECT DISTINCT user_id * 4 AS a, {_code("event_type || '@' || strftime(ts, '%Y-%m-%d %H')")} * 4 + 1 AS b FROM events),
e_ AS (SELECT a AS src, b AS dst, 1 AS et FROM e1_ UNION ALL SELECT b, a, 4 FROM e1_), v_ AS (SELECT DISTINCT a AS vid, 0 AS vtype FROM e1_ UNION SELECT DISTINCT b, 1 FROM e1_)"""
HOST = f"""h_ AS (SELECT CAST(page_id AS BIGINT) * 4 AS a, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages),
e1_ AS (SELECT DISTINCT a, {_code('host')} * 4 + 1 AS b FROM h_ WHERE host <> ''),
e_ AS (SELECT a AS src, b AS dst, 1 AS et FROM e1_ UNION ALL SELECT b, a, 4 FROM e1_), v_ AS (SELECT DISTINCT a AS vid, 0 AS vtype FROM h_ UNION SELECT DISTINCT b, 1 FROM e1_)"""
_STATS = "SELECT (SELECT count(*) FROM v_) AS n_vertices, CAST(sum(n) AS BIGINT) AS n_edges, max(n) AS max_degree, round(sum(n) / (SELECT count(*) FROM v_), 4) AS mean_degree, CAST(4 AS BIGINT) AS width FROM (SELECT dst, count(*) AS n FROM e_ GROUP BY 1)"
for _name, _sql in (("doc_typed", DOCS), ("live", LIVE), ("host", HOST)):
    QUERIES[f"m_graph_stats_{_name}"] = (lambda n: lambda s, d: M.graph_stats(getattr(G, n)(s, d)))(_name)
    ORACLES[f"m_graph_stats_{_name}"] = Q.query(_sql, last=_STATS)
    QUERIES[f"sel_direct_{_name}"] = (lambda n: lambda s, d: S.select_direct(getattr(G, n)(s, d)).records.select("root", F.get("leaves", F.lit(0)).alias("leaf")))(_name)
    ORACLES[f"sel_direct_{_name}"] = Q.query(_sql, last="SELECT dst AS root, src AS leaf FROM e_")


def _sizes(s, d):
    """Elements of the stored hierarchy against the graph, for direct and walk neighbours of every graph."""
    from hopfold.operators.hierarchy import hierarchy_size

    out = None
    for name, g in graphs(s, d).items():
        for model, select in (("conv_sum", S.select_direct), ("walk_importance", S.select_walks)):
            part = hierarchy_size(select(g), g).where("layout = 'compact'").select(F.lit(name).alias("graph"), F.lit(model).alias("model"), "elements", "graph_elements", "ratio")
            out = part if out is None else out.unionByName(part)
    return out


QUERIES["m_hier_mem_all"] = _sizes
_DIRECT = " UNION ALL ".join(
    f"SELECT * FROM (WITH {sql} SELECT '{name}' AS graph, CAST((SELECT count(*) FROM e_) + (SELECT count(*) FROM v_) + 1 AS BIGINT) AS elements)"
    for name, sql in {**{k: Q.GRAPHS[k] for k in ("shop", "cobuy", "bipartite", "nation_trade")}, "doc_typed": DOCS, "live": LIVE, "host": HOST}.items()
)
QUERIES["m_hier_mem_direct"] = lambda s, d: _sizes_direct(s, d)
ORACLES["m_hier_mem_direct"] = _DIRECT


def _sizes_direct(s, d):
    from hopfold.operators.hierarchy import hierarchy_size

    out = None
    for name, g in graphs(s, d).items():
        part = hierarchy_size(S.select_direct(g), g).where("layout = 'compact'").select(F.lit(name).alias("graph"), "elements")
        out = part if out is None else out.unionByName(part)
    return out
