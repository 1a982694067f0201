"""Streams over the event table. Every function runs all that is there now and returns the written result."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from hopfold.sources.tables import EVENT_SCHEMA
from hopfold.staging import new_path, stage


#: Folders of edges by root that the incremental layer reads again as needed.
BUCKETS = 64


def event_stream(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """Events with an event time; the schema is given, as streams must have one."""
    reader = spark.readStream.schema(EVENT_SCHEMA)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str, last_only: bool = False) -> DataFrame:
    """Run what is there into a table, one folder a micro-batch; ``last_only`` keeps the last batch (complete mode)."""
    spark = stream.sparkSession
    path = new_path(spark, "stream")
    seen: list[int] = []

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/out/batch={number}")
        seen.append(number)

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).foreachBatch(put).start()
    query.awaitTermination()
    if not seen:
        return spark.createDataFrame([], stream.schema)
    keep = [max(seen)] if last_only else sorted(set(seen))
    return spark.read.schema(stream.schema).parquet(*[f"{path}/out/batch={k}" for k in keep])


def _latest_counts(windows: DataFrame, keys: list[str]) -> DataFrame:
    """Counts of windows as updates: state of windows behind the watermark is let go; the last update of a window counts."""
    return drain(windows, "update").groupBy(*keys).agg(F.max("n").alias("n"))


def tumbling_degree(events: DataFrame) -> DataFrame:
    w = events.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return _latest_counts(w.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "n"), ["start", "user_id"])


def sliding_activity(events: DataFrame) -> DataFrame:
    w = events.withWatermark("ts", "1 hour").groupBy(F.window("ts", "2 hours", "30 minutes").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return _latest_counts(w.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n"), ["start", "event_type"])


def session_activity(events: DataFrame) -> DataFrame:
    """Sessions have no updates, and the open ones would stay out of an append: the whole result is written each time."""
    w = events.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drain(w.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "n"), "complete", True)


def pair_edges(left: DataFrame, right: DataFrame) -> DataFrame:
    """(a, b): events of one type by two users within ten minutes; both sides have watermarks, so state is bounded."""
    a = left.withWatermark("ts", "1 hour").select(F.col("event_id").alias("a"), F.col("event_type").alias("ka"), F.col("ts").alias("ta"), F.col("user_id").alias("ua"))
    b = right.withWatermark("ts", "1 hour").select(F.col("event_id").alias("b"), F.col("event_type").alias("kb"), F.col("ts").alias("tb"), F.col("user_id").alias("ub"))
    return drain(a.join(b, F.expr("ka = kb and tb > ta and tb <= ta + interval 10 minutes and ua <> ub")).select("a", "b"), "append")


def first_pairs(events: DataFrame) -> DataFrame:
    """Each (user, type) once within the watermark."""
    return drain(events.withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"), "append")


def neighbour_sets(events: DataFrame, keep_days: int = 60) -> DataFrame:
    """(user_id, n_types, n_events) kept as state for each user, the last word of each. State goes ``keep_days`` after a user's last event."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held, n = state.get if state.exists else ("", 0)
        types, last = set(filter(None, held.split("\x1f"))), 0
        for pdf in batches:
            n += len(pdf)
            types.update(pdf["event_type"].unique())
            last = max(last, int(pdf["ms"].max()))
        state.update(("\x1f".join(sorted(types)), n))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + keep_days * 86_400_000)
        yield pd.DataFrame({"user_id": [key[0]], "n_types": [len(types)], "n_events": [n]})

    rows = events.withWatermark("ts", "1 hour").select("user_id", "event_type", "ts", F.unix_millis("ts").alias("ms"))
    out = rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, n_types long, n_events long", "types string, n long", "update", GroupStateTimeout.EventTimeTimeout)
    return drain(out, "update").groupBy("user_id").agg(F.max("n_types").alias("n_types"), F.max("n_events").alias("n_events"))


def late_rows(spark: SparkSession, events: DataFrame) -> DataFrame:
    """(window_rows, kept): two files of the last day move the watermark on; of the third, which is older, all windows are dropped.

    Rows are late by the watermark that the batch before last left, so it takes two files to move it.
    """
    path = new_path(spark, "late")
    newest = events.agg(F.max("ts")).first()[0]
    recent = F.col("ts") > F.lit(newest) - F.expr("interval 1 day")
    half = F.pmod(F.xxhash64("event_id"), F.lit(2)) == 0
    for name, rows in (("a", recent & half), ("b", recent & ~half), ("c", ~recent)):
        events.where(rows).coalesce(1).write.parquet(f"{path}/{name}")
    stream = event_stream(spark, f"{path}/*", 1)
    counts = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    kept = drain(counts, "update").groupBy("start").agg(F.max("n").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("kept"))
    return events.agg(F.count("*").alias("window_rows")).crossJoin(kept)


def incremental_layer(spark: SparkSession, path: str, fold: Callable[[DataFrame], DataFrame], files: int | None = None) -> DataFrame:
    """(vid, x): a layer kept up to date by micro-batches over edges event type -> user. Roots touched by a batch are folded
    again over all their edges so far, read from the buckets of these roots only; the newest row of a root counts."""
    base = new_path(spark, "live")

    def step(batch: DataFrame, number: int) -> None:
        edges = batch.select(F.col("user_id").alias("dst"), F.pmod(F.xxhash64("event_type"), F.lit(997)).alias("src"))
        edges = edges.withColumn("bucket", F.pmod(F.xxhash64("dst"), F.lit(BUCKETS)).cast("int"))
        edges.write.mode("overwrite").partitionBy("bucket").parquet(f"{base}/edges/batch={number}")
        mine = spark.read.parquet(f"{base}/edges/batch={number}")
        buckets = [r["bucket"] for r in mine.select("bucket").distinct().collect()]  # at most BUCKETS rows
        known = spark.read.parquet(f"{base}/edges").where(F.col("bucket").isin(buckets)).select("src", "dst")
        fold(known.join(mine.select("dst").distinct(), "dst", "left_semi")).withColumn("batch_no", F.lit(number)).write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    query = event_stream(spark, path, files).writeStream.option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).foreachBatch(step).start()
    query.awaitTermination()
    rows = spark.read.parquet(f"{base}/out").drop("batch")
    return rows.groupBy("vid").agg(F.max_by("x", "batch_no").alias("x"))


def full_layer(events: DataFrame, fold: Callable[[DataFrame], DataFrame]) -> DataFrame:
    return fold(stage(events.select(F.pmod(F.xxhash64("event_type"), F.lit(997)).alias("src"), F.col("user_id").alias("dst")), "edges"))
