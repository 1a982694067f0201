"""Cosine top-k of a stated query set against all rows, in blocks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopfold.session import ship

#: Queries that go to the executors at once, and base rows compared with them at once: a tile of scores takes 64 MB.
QUERY_BLOCK = 4096
TILE = 2048


def _blocks(queries: DataFrame, size: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    ids, rows = [], []
    for r in queries.select("vid", "x").toLocalIterator():
        ids.append(r["vid"])
        rows.append(r["x"])
        if len(ids) == size:
            yield np.array(ids, np.int64), np.array(rows)
            ids, rows = [], []
    if ids:
        yield np.array(ids, np.int64), np.array(rows)


def nearest(queries: DataFrame, base: DataFrame, k: int, block: int = QUERY_BLOCK, skip_self: bool = True) -> DataFrame:
    """(vid, other, score, rank): the k most similar base rows of each query row, ties by smaller id.

    A block of queries goes to the executors. A task holds the k best scores of
    every query so far and gives on what reaches them, ties and all; a window
    over these few rows of each query settles the ranks.
    """
    spark = base.sparkSession
    ship(spark)
    found: DataFrame | None = None
    for ids, x in _blocks(queries, block):
        sent = spark.sparkContext.broadcast((ids, x / np.linalg.norm(x, axis=1, keepdims=True)))

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            qid, q = sent.value
            best = np.full((len(qid), k), -np.inf)
            for batch in batches:
                for lo in range(0, batch.num_rows, TILE):
                    tile = batch.slice(lo, TILE)
                    other = tile.column(0).to_numpy()
                    rows = tile.column(1).flatten().to_numpy().reshape(len(other), -1)
                    score = q @ (rows / np.linalg.norm(rows, axis=1, keepdims=True)).T
                    if skip_self:
                        score[qid[:, None] == other[None, :]] = -np.inf
                    rounded = np.round(score, 9)
                    top = np.partition(rounded, -k, axis=1)[:, -k:] if rounded.shape[1] > k else rounded
                    best = np.partition(np.concatenate([best, top], axis=1), -k, axis=1)[:, -k:]
                    at, col = np.nonzero((rounded >= best.min(axis=1)[:, None]) & np.isfinite(rounded))
                    yield pa.RecordBatch.from_arrays([pa.array(qid[at]), pa.array(other[col]), pa.array(score[at, col])], names=["vid", "other", "score"])

        part = base.select("vid", "x").mapInArrow(run, "vid long, other long, score double")
        found = part if found is None else found.unionByName(part)
    if found is None:
        return spark.createDataFrame([], "vid long, other long, score double, rank int")
    w = Window.partitionBy("vid").orderBy(F.round("score", 9).desc(), "other")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
