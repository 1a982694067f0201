"""Loaders of the given tables, round trips through file formats, and table sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from hopfold.staging import new_path

TABLES = tuple("region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split())

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """Write ``df`` as csv, json, orc or parquet and read it with its own schema."""
    spark, path = df.sparkSession, new_path(df.sparkSession, kind)
    df.write.format(kind).save(path)
    return spark.read.schema(df.schema).format(kind).load(path)


def partitioned_round_trip(df: DataFrame, by: str) -> DataFrame:
    """Write by value of a column, so that reading with a filter on it lists only those folders."""
    path = new_path(df.sparkSession, "parts")
    df.write.partitionBy(by).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """A table whose files are hashed and sorted by ``key``: joins of two such tables need no exchange."""
    spark = df.sparkSession
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).option("path", new_path(spark, name)).saveAsTable(name)
    return spark.table(name)
