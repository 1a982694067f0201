"""Table access, staged tables and small column helpers shared by the operators."""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hopfold.session import ship
from hopfold.staging import new_path, shared_dir, stage

__all__ = ["HOT_SHARE", "SPACES", "bit_pages", "in_sieve", "join_counted", "map_batches", "new_path", "part_count", "runs_of", "shared_dir", "sieved", "split_words", "stage", "table"]

#: Bytes of rows that a Python worker gets at once: memory does not grow with the length of the texts.
BATCH_BYTES = 8 << 20
_BYTES, _DEFAULT = "spark.sql.execution.arrow.maxBytesPerBatch", "67108864b"
#: Separators of words where the contracts say ``[^\x20\x09-\x0D]+``.
SPACES = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def part_count(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def split_words(text: Column) -> Column:
    """Words ``[^\x20\x09-\x0D]+`` of a text as an array; null and blank texts have none."""
    spaced = F.translate(F.coalesce(text, F.lit("")), SPACES[1:], " " * (len(SPACES) - 1))
    return F.array_remove(F.split(spaced, " ", -1), "")


def give_back() -> None:
    """Return to the system what Arrow and the C library keep after use: workers live on, and others need the memory."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not every C library has it
        ctypes.CDLL(None).malloc_trim(0)


def runs_of(batch: pa.RecordBatch, column: int, most: int = BATCH_BYTES // 8) -> Iterator[pa.RecordBatch]:
    """All rows of a batch, as runs whose texts in ``column`` have at most ``most`` bytes, or of one row."""
    ends, done = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)), 0
    while done < len(ends):
        before = int(ends[done - 1]) if done else 0
        stop = max(done + 1, int(np.searchsorted(ends, before + most, "right")))
        yield batch.slice(done, stop - done)
        done = stop


def map_batches(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    """``mapInArrow`` with this package at hand in the workers, in batches of a bounded size.

    The bound is a setting of the running session; a session with a bound of its own keeps it.
    After its task a worker gives back what it has freed.
    """
    spark = df.sparkSession
    ship(spark)

    def lean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            give_back()

    if spark.conf.get(_BYTES) == _DEFAULT:
        spark.conf.set(_BYTES, str(BATCH_BYTES))
    return df.mapInArrow(lean, schema)


#: Bits of a sieve at most (64 MB when broadcast); a sieve for more keys than that lets more rows through, and none is built where half would pass.
SIEVE_BITS = 2**29
_PAGE_BITS = 32_768


def bit_pages(rows: DataFrame, place: Column) -> DataFrame:
    """(page, bits): a bit map of all places, in pages of 4 KB."""
    page, at = F.floor(place / _PAGE_BITS).cast("int"), F.pmod(place, F.lit(_PAGE_BITS)).cast("long")
    return rows.select(page.alias("page"), at.alias("at")).groupBy("page").agg(F.bitmap_construct_agg("at").alias("bits"))


def in_sieve(rows: DataFrame, keys: DataFrame, names: list[str]) -> DataFrame:
    """``rows`` with __hf_maybe: whether the columns ``names`` may be in ``keys`` (a staged table of distinct keys).

    A bit map of the hashed keys is broadcast: it is true for every key, and for
    about one other row in sixteen. Its size is bounded by ``SIEVE_BITS``.
    """
    count = keys.count()
    bits = min(SIEVE_BITS, max(_PAGE_BITS, 1 << (16 * count).bit_length()))
    if 2 * count > bits:
        return rows.withColumn("__hf_maybe", F.lit(True))
    place = F.pmod(F.xxhash64(*names), F.lit(bits))
    pages = bit_pages(keys, place).withColumnsRenamed({"page": "__hf_page", "bits": "__hf_bits"})
    at = F.pmod(place, F.lit(_PAGE_BITS)).cast("int")
    byte = F.conv(F.hex(F.substring("__hf_bits", F.floor(at / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    joined = rows.join(F.broadcast(pages), F.floor(place / _PAGE_BITS).cast("int") == F.col("__hf_page"), "left")
    return joined.withColumn("__hf_maybe", F.col("__hf_bits").isNotNull() & (F.getbit(byte, at % 8) == 1)).drop("__hf_page", "__hf_bits")


def sieved(rows: DataFrame, keys: DataFrame, names: list[str]) -> DataFrame:
    """``rows`` without most of those whose columns ``names`` are not in ``keys``; no key is lost."""
    return in_sieve(rows, keys, names).where("__hf_maybe").drop("__hf_maybe")


#: Keys with more than this share of all rows are joined by broadcast; there are fewer of them than its inverse.
HOT_SHARE = 1 / 5000


def join_counted(rows: DataFrame, table: DataFrame, names: list[str], n: str) -> DataFrame:
    """Inner join of ``rows`` with a staged ``table`` of distinct keys whose column ``n`` counts the rows of each key.

    Keys with a large share of all rows would each fill one task: they are joined by
    broadcast (at most 1 / HOT_SHARE of them), the others by a shuffle.
    """
    total = table.agg(F.sum(n)).first()[0] or 0
    hot = F.col(n) > total * HOT_SHARE
    many = F.broadcast(table.where(hot))
    cold = rows.join(F.broadcast(table.where(hot).select(*names)), names, "left_anti").join(table.where(~hot), names)
    return rows.join(many, names).unionByName(cold)
