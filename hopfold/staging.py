"""Staged tables: a DataFrame written once to the folder all executors share, and read back.

Every table belongs to the query that wrote it. A result is lazy, so its tables
must outlive the call that made it: ``owned`` queries let go of the tables of
the query before the last one when they begin. What is left goes when the
driver's process ends.
"""

from __future__ import annotations

import atexit
import contextlib
import functools
import tempfile
import uuid
from collections import deque
from collections.abc import Callable, Iterator
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession

_OWN: str | None = None
#: Folder of the query that runs, below the folder of the application.
_OWNER: ContextVar[str] = ContextVar("owner", default="loose")
#: Queries whose tables are still there, oldest first.
_KEPT: deque[str] = deque()
KEPT_QUERIES = 1


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` of the session.

    Only a local master without that setting gets a folder of its own (tests).
    """
    conf = spark.sparkContext.getConf()
    found = conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    global _OWN
    if _OWN is None:
        _OWN = tempfile.mkdtemp(prefix="hopfold-")
    return "file://" + _OWN


def _app_dir(spark: SparkSession) -> str:
    path = f"{shared_dir(spark)}/hopfold/{spark.sparkContext.applicationId}"
    if path not in _ENDS:
        _ENDS.add(path)
        atexit.register(_drop_quietly, spark, path)
    return path


_ENDS: set[str] = set()


def drop(spark: SparkSession, path: str) -> None:
    """Delete a folder, wherever Spark keeps it."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _drop_quietly(spark: SparkSession, path: str) -> None:
    with contextlib.suppress(Exception):  # the session may be gone by then
        drop(spark, path)


def new_path(spark: SparkSession, name: str) -> str:
    return f"{_app_dir(spark)}/{_OWNER.get()}/{uuid.uuid4().hex}/{name}"


def stage(df: DataFrame, name: str) -> DataFrame:
    """Cut lineage by a table: it survives lost executors and is read by columns."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def kept_for_now(df: DataFrame, name: str) -> Iterator[DataFrame]:
    """A staged table that goes at the end of the block."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    try:
        yield spark.read.schema(df.schema).parquet(path)
    finally:
        drop(spark, path)


def owned(fn: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """A query (spark, ...) with tables of its own, which go when the query after the next one begins."""

    @functools.wraps(fn)
    def run(spark: SparkSession, *args, **options) -> DataFrame:
        if _OWNER.get() != "loose":
            return fn(spark, *args, **options)  # part of another query
        while len(_KEPT) > KEPT_QUERIES:
            drop(spark, f"{_app_dir(spark)}/{_KEPT.popleft()}")
        name = uuid.uuid4().hex
        _KEPT.append(name)
        token = _OWNER.set(name)
        try:
            return fn(spark, *args, **options)
        finally:
            _OWNER.reset(token)

    return run
