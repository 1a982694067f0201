"""The update of a layer: the folded vector, alone or with the vertex's own, through a small dense map."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopfold.functions import vector as V
from hopfold.session import ship

#: Widths up to which a dense map is generated columns; wider ones run as matrix blocks.
EXPRESSION_WIDTH = 64


def combined(own: DataFrame, folded: DataFrame, d: int, combine: str = "add") -> DataFrame:
    """(vid, x): the own vector and the folded one added or one after the other, or the folded one alone. ``own`` lists
    the roots; those without a folded vector count as zero."""
    rows = own.select("vid", "x").join(folded.select("vid", F.col("x").alias("__a")), "vid", "left").withColumn("__a", F.coalesce("__a", V.zeros(d)))
    mixed = {"none": lambda: F.col("__a"), "add": lambda: V.add(F.col("x"), F.col("__a")), "concat": lambda: F.concat("x", "__a")}[combine]()
    return rows.select("vid", mixed.alias("x"))


def update(own: DataFrame, folded: DataFrame, w: V.Matrix, combine: str = "add", act: str = "relu", bias=None) -> DataFrame:
    """(vid, x): act(combine(own, folded) W + b)."""
    return dense(combined(own, folded, len(w) // 2 if combine == "concat" else len(w), combine), w, act, bias)


def dense(rows: DataFrame, w: V.Matrix, act: str = "relu", bias=None) -> DataFrame:
    if max(len(w), len(w[0])) > EXPRESSION_WIDTH or len(w) * len(w[0]) > 1024:
        return dense_blocks(rows, w, act, bias)
    return rows.select("vid", V.activate(V.matmul(F.col("x"), w, bias), act).alias("x"))


def dense_blocks(rows: DataFrame, w: V.Matrix, act: str = "relu", bias=None) -> DataFrame:
    """The same map on Arrow batches with one matrix product each."""
    spark = rows.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast((np.array(w, float), None if bias is None else np.array(bias, float)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, b = sent.value
        for batch in batches:
            x = np.array(batch.column(1).to_pylist(), float).reshape(-1, m.shape[0]) @ m
            x = _act(x if b is None else x + b, act)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(x), pa.list_(pa.float64()))], names=["vid", "x"])

    return rows.select("vid", "x").mapInArrow(run, "vid long, x array<double>")


def _act(x: np.ndarray, kind: str) -> np.ndarray:
    if kind == "relu":
        return np.maximum(x, 0)
    if kind == "leaky":
        return np.where(x > 0, x, 0.01 * x)
    if kind == "sigmoid":
        return 1 / (1 + np.exp(-x))
    if kind == "tanh":
        return np.tanh(x)
    if kind == "softmax":
        e = np.exp(x - x.max(axis=1, keepdims=True))
        return e / e.sum(axis=1, keepdims=True)
    return x
