"""Removal of lines that repeat elsewhere, by overlapping three-line windows.

Every three consecutive lines of a document are a window, named by 128 bits of
hash. A window found more than once keeps its first occurrence in the order
(doc_id, place, text hash); every later one covers its three lines, covered places of a
document are merged to ranges, and the lines in them go. Only built-in column
functions run: windows are counted with partial aggregation, and the lines of a
document are cut by slices between the merged ranges, linear in its lines.

Defined results: a null text stays null and has no lines; an empty text has one
empty line; texts of fewer than three lines have no window; a window of blank
lines never counts as repeated; rows that share ``doc_id`` and text are one
document and are treated alike; texts under one ``doc_id`` are documents of
their own, in the order of their hash where their windows share a place; ``doc_id`` null sorts before all others; other
columns are ignored by ``dedup_lines`` and kept by ``without_repeated_lines``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopfold.llm.common import join_counted, stage

WINDOW = 3


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def windows(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(d, t, at, a, b): document, text hash, place of the first line, and the two halves of the window's hash."""
    lines = F.transform(_lines(F.col("text")), lambda x: F.when(F.trim(F.translate(x, "\t\r\x0b\x0c", "    ")) == "", F.lit(None)).otherwise(x))
    hashed = docs.where("text is not null").select(
        F.col("doc_id").cast("long").alias("d"),
        F.xxhash64("text").alias("t"),
        F.transform(lines, lambda x: F.when(x.isNotNull(), F.struct(F.xxhash64(x).alias("a"), F.xxhash64(F.lit(window), x).alias("b")))).alias("h"),
    )
    hashed = hashed.where(F.size("h") >= window)
    runs = F.filter(
        F.transform(
            F.sequence(F.lit(0), F.size("h") - window),
            lambda i: F.struct(
                i.alias("at"),
                F.xxhash64(*[F.get("h", i + k)["a"] for k in range(window)], *[F.get("h", i + k).isNull() for k in range(window)]).alias("a"),
                F.xxhash64(*[F.get("h", i + k)["b"] for k in range(window)], *[F.get("h", i + k).isNull() for k in range(window)]).alias("b"),
                F.array(*[F.get("h", i + k).isNull() for k in range(window)]).alias("blank"),
            ),
        ),
        lambda w: F.exists(w["blank"], lambda x: ~x),
    )
    return hashed.select("d", "t", F.explode(runs).alias("w")).select("d", "t", F.col("w.at").alias("at"), F.col("w.a").alias("a"), F.col("w.b").alias("b"))


def _place() -> Column:
    """Document, line and (where one id has several texts) 31 bits of the text's hash in one sortable number."""
    d, at, t = F.coalesce(F.col("d"), F.lit(-(2**63)).cast("long")), F.col("at"), F.pmod("t", F.lit(2**31))
    half = F.lit(2**31).cast("decimal(10,0)")
    whole = (d.cast("decimal(20,0)") * half + at).cast("decimal(29,0)")
    return (whole * half + t).cast("decimal(38,0)")


def _repeated(found: DataFrame) -> DataFrame:
    """(a, b, first, n): windows that occur twice or more, with their first place and number."""
    rows = found.select("a", "b", _place().alias("place"))
    return rows.groupBy("a", "b").agg(F.min("place").alias("first"), F.max("place").alias("last"), F.count("*").alias("n")).where("first < last").drop("last")


def covered(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(d, t, ranges): merged line ranges [lo, hi) of later occurrences; only documents that have some."""
    found = stage(windows(docs, window), "windows")
    repeated = stage(_repeated(found), "repeated")
    later = join_counted(found, repeated, ["a", "b"], "n").where(_place() > F.col("first")).select("d", "t", "at")
    p = F.col("p")
    starts = F.filter(p, lambda x, i: (i == 0) | (x > F.get(p, i - 1) + window))
    ends = F.transform(F.filter(p, lambda x, i: (i == F.size(p) - 1) | (F.get(p, i + 1) > x + window)), lambda x: x + window)
    merged = F.zip_with(starts, ends, lambda a, b: F.struct(a.alias("lo"), b.alias("hi")))
    return later.groupBy("d", "t").agg(F.sort_array(F.collect_set("at")).alias("p")).select("d", "t", merged.alias("ranges"))


def _kept_lines(lines: Column, ranges: Column) -> Column:
    n = F.size(ranges)
    gaps = F.transform(
        F.sequence(F.lit(0), n),
        lambda i: F.struct(
            F.when(i == 0, F.lit(0)).otherwise(F.get(ranges, i - 1)["hi"]).alias("lo"),
            F.when(i == n, F.size(lines)).otherwise(F.get(ranges, i)["lo"]).alias("hi"),
        ),
    )
    return F.flatten(F.transform(gaps, lambda g: F.slice(lines, g["lo"] + 1, g["hi"] - g["lo"])))


def without_repeated_lines(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """``docs`` with the shortened text, and __hf_lines and __hf_removed (lines before, lines removed)."""
    cut = covered(docs, window)
    keyed = docs.withColumns({"__hf_d": F.col("doc_id").cast("long"), "__hf_t": F.xxhash64("text")})
    cut = cut.select(F.col("d").alias("__hf_cd"), F.col("t").alias("__hf_ct"), F.col("ranges").alias("__hf_ranges"))
    joined = keyed.join(cut, F.col("__hf_d").eqNullSafe(F.col("__hf_cd")) & (F.col("__hf_t") == F.col("__hf_ct")), "left")
    lines = _lines(F.col("text"))
    text = F.when(F.col("__hf_ranges").isNull(), F.col("text")).otherwise(F.array_join(_kept_lines(lines, F.col("__hf_ranges")), "\n"))
    removed = F.coalesce(F.aggregate("__hf_ranges", F.lit(0), lambda acc, r: acc + r["hi"] - r["lo"]), F.lit(0)).cast("long")
    count = F.when(F.col("text").isNull(), F.lit(0)).otherwise(F.size(lines)).cast("long")
    others = [F.col(f"`{c}`") for c in docs.columns if c != "text"]
    return joined.select(*others, text.alias("text"), count.alias("__hf_lines"), removed.alias("__hf_removed"))


def dedup_lines(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc_id, n_lines, n_removed, text), one row per document row."""
    got = without_repeated_lines(docs.select("doc_id", "text"), window)
    return got.select("doc_id", F.col("__hf_lines").alias("n_lines"), F.col("__hf_removed").alias("n_removed"), "text")
