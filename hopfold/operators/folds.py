"""Folds: how the vectors of a group become one vector.

``fold_groups`` runs a fold over grouped rows of (keys, x). Mergeable folds are
scalar aggregates, so Spark combines them before the exchange. Softmax and
attention take two of them: the greatest value (or score) of a group first, then
sums of exponentials that cannot overflow; no group is ever sorted or gathered.
Only the ordered fold needs its group as a list.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopfold.functions import vector as V


@dataclass(frozen=True)
class Fold:
    """``kind`` names the rule; ``linear`` folds may be moved past a dense map; ``mergeable`` ones have partial states."""

    kind: str
    linear: bool = False
    mergeable: bool = True
    attention: tuple[float, ...] = ()
    decay: float = 0.5
    user: Callable | None = None


SUM = Fold("sum", linear=True)
MEAN = Fold("mean", linear=True)
MAX = Fold("max")
MIN = Fold("min")
COUNT = Fold("count")
SOFTMAX = Fold("softmax")
WEIGHTED_SUM = Fold("weighted_sum", linear=True)
ORDERED = Fold("ordered", mergeable=False)
CONCAT = Fold("concat", mergeable=False)


def attention(weights: tuple[float, ...]) -> Fold:
    return Fold("attention", attention=tuple(weights))


def user(fn: Callable) -> Fold:
    """A fold of one dimension's values to one value, as a grouped pandas function (Series -> float)."""
    return Fold("user", user=fn)


_PLAIN: dict[str, Callable[[Column], Column]] = {"sum": F.sum, "mean": F.avg, "max": F.max, "min": F.min}


def fold_groups(rows: DataFrame, keys: list[str], fold: Fold, d: int, order: str | None = None) -> DataFrame:
    """(keys, x) from rows of (keys, x[, weight][, order])."""
    x = V.items(F.col("x"), d)
    if fold.kind in _PLAIN:
        return _gather(rows.groupBy(*keys).agg(*[_PLAIN[fold.kind](c).alias(f"__x{i}") for i, c in enumerate(x)]), keys, d)
    if fold.kind == "count":
        return rows.groupBy(*keys).agg(F.array(F.count("*").cast("double")).alias("x"))
    if fold.kind == "weighted_sum":
        return _gather(rows.groupBy(*keys).agg(*[F.sum(F.col("weight") * c).alias(f"__x{i}") for i, c in enumerate(x)]), keys, d)
    if fold.kind == "softmax":
        flat = rows.select(*keys, *[c.alias(f"__x{i}") for i, c in enumerate(x)])
        tops = flat.groupBy(*keys).agg(*[F.max(f"__x{i}").alias(f"__m{i}") for i in range(d)])
        e = [F.exp(F.col(f"__x{i}") - F.col(f"__m{i}")) for i in range(d)]
        sums = flat.join(tops, keys).groupBy(*keys).agg(*[(F.sum(F.col(f"__x{i}") * e[i]) / F.sum(e[i])).alias(f"__y{i}") for i in range(d)])
        return sums.select(*keys, F.array(*[F.col(f"__y{i}") for i in range(d)]).alias("x"))
    if fold.kind == "attention":
        score = V.ACTIVATIONS["leaky"](sum((c * float(a) for c, a in zip(x, fold.attention, strict=True)), F.lit(0.0)))
        scored = rows.select(*keys, "x", score.alias("__s"))
        tops = scored.groupBy(*keys).agg(F.max("__s").alias("__m"))
        scored = scored.join(tops, keys).withColumn("__e", F.exp(F.col("__s") - F.col("__m")))
        return _gather(scored.groupBy(*keys).agg(*[(F.sum(c * F.col("__e")) / F.sum("__e")).alias(f"__x{i}") for i, c in enumerate(x)]), keys, d)
    if fold.kind == "ordered":
        # state <- decay * state + x, in the order of the group: no partial state exists
        listed = rows.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct(F.col(order or "leaf").alias("o"), F.col("x").alias("x")))).alias("g"))
        step = F.aggregate("g", V.zeros(d), lambda acc, r: F.zip_with(acc, r["x"], lambda a, b: a * fold.decay + b))
        return listed.select(*keys, step.alias("x"))
    if fold.kind == "user":
        call = F.pandas_udf(fold.user, "double", F.PandasUDFType.GROUPED_AGG)
        return _gather(rows.groupBy(*keys).agg(*[call(c).alias(f"__x{i}") for i, c in enumerate(x)]), keys, d)
    raise ValueError(f"{fold.kind} does not fold groups")


def _gather(df: DataFrame, keys: list[str], d: int) -> DataFrame:
    return df.select(*keys, F.array(*[F.col(f"__x{i}") for i in range(d)]).alias("x"))


def with_empty(folded: DataFrame, roots: DataFrame, d: int, empty: str = "zero") -> DataFrame:
    """Adds roots without neighbours, as zero vectors or nulls."""
    out = roots.select("vid").join(folded, "vid", "left")
    return out.select("vid", F.coalesce("x", V.zeros(d)).alias("x")) if empty == "zero" else out


def dense_gap(slots: Column, n_slots: int, d: int, kind: str = "sum", present: Column | None = None) -> Column:
    """Row-local fold of ``n_slots`` vectors that lie one after the other in one array: a reshape, no exchange."""
    views = [F.slice(slots, 1 + t * d, d) for t in range(n_slots)]
    if kind == "concat":
        return F.concat(*views)
    if kind in ("max", "min"):
        pick = F.greatest if kind == "max" else F.least
        out = views[0]
        for v in views[1:]:
            out = F.zip_with(out, v, lambda a, b: pick(a, b))
        return out
    out = views[0]
    for v in views[1:]:
        out = V.add(out, v)
    if kind == "mean":
        return V.scale(out, F.lit(1.0) / F.greatest(present if present is not None else F.lit(n_slots), F.lit(1)))
    return out
