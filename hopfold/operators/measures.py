"""What the experiments count: sizes, messages, redundancy, balance, overlap, accuracy, and timers for stages."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopfold.graph import PropertyGraph
from hopfold.operators.hierarchy import DependencyHierarchy


def graph_stats(g: PropertyGraph) -> DataFrame:
    """(n_vertices, n_edges, max_degree, mean_degree, width): one row."""
    deg = g.edges.groupBy("dst").agg(F.count("*").alias("n"))
    v = g.vertices.agg(F.count("*").alias("n_vertices"))
    e = deg.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n_edges"), F.coalesce(F.max("n"), F.lit(0)).alias("max_degree"))
    return v.crossJoin(e).select("n_vertices", "n_edges", "max_degree", F.round(F.col("n_edges") / F.col("n_vertices"), 4).alias("mean_degree"), F.lit(g.width).cast("long").alias("width"))


def message_volume(h: DependencyHierarchy, g: PropertyGraph, d: int) -> DataFrame:
    """(messages, vals, ratio): vectors a gather materialises, their numbers, and the ratio to all features stored."""
    m = h.records.agg(F.coalesce(F.sum(F.size("leaves")), F.lit(0)).cast("long").alias("messages"))
    v = g.vertices.agg(F.count("*").alias("n"))
    return m.crossJoin(v).select("messages", (F.col("messages") * d).alias("vals"), F.round(F.col("messages") / F.col("n"), 4).alias("ratio"))


def nbr_sizes(h: DependencyHierarchy) -> DataFrame:
    """(roots, records, mean_records): how many neighbours a root has on average."""
    return h.records.agg(F.count_distinct("root").alias("roots"), F.count("*").alias("records")).select("roots", "records", F.round(F.col("records") / F.greatest("roots", F.lit(1)), 4).alias("mean_records"))


def topk_overlap(a: DependencyHierarchy, b: DependencyHierarchy, k: int) -> DataFrame:
    """(roots, overlap): mean share of the k neighbours of ``a`` that are neighbours in ``b`` too."""
    pa = a.records.select("root", F.get("leaves", F.lit(0)).alias("leaf"))
    pb = b.records.select("root", F.get("leaves", F.lit(0)).alias("leaf"))
    both = pa.join(pb, ["root", "leaf"]).groupBy("root").agg(F.count("*").alias("n"))
    return pa.select("root").distinct().join(both, "root", "left").agg(F.count("*").alias("roots"), F.round(F.sum(F.coalesce("n", F.lit(0))) / (F.count("*") * k), 4).alias("overlap"))


def closure_redundancy(sizes: DataFrame, g: PropertyGraph) -> DataFrame:
    """(vertex_ratio, edge_ratio): work of all mini-batch closures against one pass over the graph."""
    s = sizes.agg(F.sum("n_vertices").alias("sv"), F.sum("n_edges").alias("se"))
    all_rows = s.crossJoin(g.vertices.agg(F.count("*").alias("v"))).crossJoin(g.edges.select("src", "dst").distinct().agg(F.count("*").alias("e")))
    return all_rows.select(F.round(F.col("sv") / F.col("v"), 4).alias("vertex_ratio"), F.round(F.col("se") / F.col("e"), 4).alias("edge_ratio"))


def classification_report(pred: DataFrame, labels: DataFrame) -> DataFrame:
    """(n, accuracy, macro_f1) of (vid, cls) against (vid, label)."""
    j = pred.join(labels, "vid")
    per = j.select(F.explode(F.array(F.struct(F.col("cls").alias("c"), (F.col("cls") == F.col("label")).cast("int").alias("tp"), F.lit(1).alias("p"), F.lit(0).alias("t")), F.struct(F.col("label").alias("c"), F.lit(0).alias("tp"), F.lit(0).alias("p"), F.lit(1).alias("t")))).alias("r")).select("r.*")
    f1 = per.groupBy("c").agg(F.sum("tp").alias("tp"), F.sum("p").alias("p"), F.sum("t").alias("t")).select((2.0 * F.col("tp") / (F.col("p") + F.col("t"))).alias("f1"))
    acc = j.agg(F.count("*").alias("n"), F.round(F.avg((F.col("cls") == F.col("label")).cast("double")), 4).alias("accuracy"))
    return acc.crossJoin(f1.agg(F.round(F.avg("f1"), 4).alias("macro_f1")))


@contextmanager
def stage_timer(log: list[tuple[str, float]], name: str):
    """Appends (stage, seconds) to the log."""
    began = time.time()
    yield
    log.append((name, time.time() - began))


def run_all(df: DataFrame) -> None:
    """Force all rows without keeping them."""
    df.write.format("noop").mode("overwrite").save()
