"""Reproducible draws: the first eight hex digits of an md5, equal in Spark SQL and in the oracle engine."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = 2**32


def _text(part: Column | str | int) -> Column:
    return part.cast("string") if isinstance(part, Column) else F.lit(str(part))


def draw(*parts: Column | str | int) -> Column:
    """A whole number below 2**32 from the parts, joined by bars."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *map(_text, parts)).cast("binary")), 1, 8), 16, 10).cast("long")


def unit(*parts: Column | str | int) -> Column:
    """A number in (0, 1)."""
    return (draw(*parts) + 0.5) / SPAN


def sql_draw(*parts: str) -> str:
    """The same draw as oracle SQL; parts are SQL expressions."""
    return "CAST('0x' || substr(md5(concat_ws('|', " + ", ".join(parts) + ")), 1, 8) AS BIGINT)"
