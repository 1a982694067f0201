"""Exact histogram of encoded lengths, and what its suffix sums answer.

Documents are counted by encoded length inside each task, the counts are added
up, and one pass of suffix sums over the distinct lengths gives, for every
context limit, the documents and ids at or above it and the total after
truncation. The suffix sums run in two levels (inside ranges of lengths, then
over ranges), so no task holds more than a range of lengths.

Defined results: null and empty texts have length 0; repeated rows count each;
an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopfold.llm.common import map_batches, stage
from hopfold.llm.tokens import encoder

RANGE = 256


def length_histogram(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(n_tokens, n_docs)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, counts = encoder(vocabulary), Counter()
        for batch in batches:
            counts.update(enc.counts(batch.column(0)).tolist())
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.int64()), pa.array(list(counts.values()), pa.int64())], names=["n_tokens", "n"])

    return map_batches(docs.select(F.col("text").cast("string")), run, "n_tokens long, n long").groupBy("n_tokens").agg(F.sum("n").alias("n_docs"))


def with_suffix_sums(histogram: DataFrame) -> DataFrame:
    """Adds docs_from, tokens_from (documents and ids at this length or above) and truncated_total (ids left at this limit)."""
    h = histogram.select("n_tokens", "n_docs", (F.col("n_tokens") * F.col("n_docs")).alias("ids"), F.floor(F.col("n_tokens") / RANGE).alias("r"))
    ranges = h.groupBy("r").agg(F.sum("n_docs").alias("rd"), F.sum("ids").alias("ri"))
    above = Window.orderBy(F.col("r").desc()).rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.orderBy(F.col("r").desc()).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    ranges = ranges.select("r", F.coalesce(F.sum("rd").over(above), F.lit(0)).alias("rd"), F.coalesce(F.sum("ri").over(above), F.lit(0)).alias("ri"), F.sum("ri").over(everything).alias("total"))
    inside = Window.partitionBy("r").orderBy(F.col("n_tokens").desc())
    own = h.withColumns({"d": F.sum("n_docs").over(inside), "i": F.sum("ids").over(inside)})
    docs_from, tokens_from = F.col("d") + F.col("rd"), F.col("i") + F.col("ri")
    return own.join(ranges, "r").select(
        "n_tokens",
        "n_docs",
        docs_from.alias("docs_from"),
        tokens_from.alias("tokens_from"),
        (F.col("total") - tokens_from + F.col("n_tokens") * docs_from).alias("truncated_total"),
    )


def token_counts(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    return with_suffix_sums(stage(length_histogram(docs, vocabulary), "lengths"))  # read twice, encoded once


def truncated_total(sums: DataFrame, limit: int) -> int:
    """Ids left when every document is cut at ``limit``."""
    row = sums.where(F.col("n_tokens") >= limit).agg(F.max("docs_from"), F.max("tokens_from")).first()
    total = sums.agg(F.max("tokens_from")).first()[0] or 0
    return total - (row[1] or 0) + limit * (row[0] or 0)


def length_quantile(sums: DataFrame, q: float) -> int | None:
    """Smallest length with at least a share ``q`` of the documents at or below it."""
    n = sums.agg(F.max("docs_from")).first()[0]
    if not n:
        return None
    return sums.where((F.lit(n) - F.col("docs_from") + F.col("n_docs")) >= q * n).agg(F.min("n_tokens")).first()[0]
