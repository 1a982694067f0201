"""Vectors as ARRAY<DOUBLE>: algebra as column expressions, and dense maps with small driver-side weights."""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

Matrix = Sequence[Sequence[float]]


def weight(layer: int, i: int, j: int) -> float:
    """Deterministic test weight of input i and output j in a layer; SQL oracles use the same formula."""
    return ((7 * i + 13 * j + 5 * layer) % 11 - 5) / 10


def weights(layer: int, n_in: int, n_out: int) -> list[list[float]]:
    return [[weight(layer, i, j) for j in range(n_out)] for i in range(n_in)]


def vec(*values: float) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def zeros(n: int) -> Column:
    return F.array_repeat(F.lit(0.0), n)


def add(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def sub(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x - y)


def scale(a: Column, s: Column | float) -> Column:
    s = s if isinstance(s, Column) else F.lit(float(s))
    return F.transform(a, lambda x: x * s)


def total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda acc, x: acc + x)


def dot(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: x * y))


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    return dot(a, b) / (norm(a) * norm(b))


def items(a: Column, n: int) -> list[Column]:
    return [F.get(a, F.lit(i)) for i in range(n)]


def matmul(x: Column, w: Matrix, bias: Sequence[float] | None = None) -> Column:
    """x·W (+ bias) as generated sums; weights are literals, so the whole map stays in one generated stage."""
    parts = items(x, len(w))
    out = []
    for j in range(len(w[0])):
        terms = [p * F.lit(float(w[i][j])) for i, p in enumerate(parts) if w[i][j] != 0]
        value = sum(terms[1:], terms[0]) if terms else F.lit(0.0)
        out.append(value + F.lit(float(bias[j])) if bias is not None else value)
    return F.array(*out)


ACTIVATIONS: dict[str, Callable[[Column], Column]] = {
    "identity": lambda x: x,
    "relu": lambda x: F.greatest(x, F.lit(0.0)),
    "leaky": lambda x: F.when(x > 0, x).otherwise(x * 0.01),
    "sigmoid": lambda x: 1.0 / (1.0 + F.exp(-x)),
    "tanh": F.tanh,
}


def softmax(a: Column) -> Column:
    """Row softmax, shifted by the row's maximum."""

    def shifted(e: Column) -> Column:
        return F.transform(e, lambda x: x / total(e))

    top = F.array_max(a)
    exps = F.transform(a, lambda x: F.exp(x - top))
    return F.element_at(F.transform(F.array(exps), shifted), 1)


def activate(a: Column, kind: str) -> Column:
    return softmax(a) if kind == "softmax" else F.transform(a, ACTIVATIONS[kind])


def long_form(df, x: str = "x", digits: int = 4, **keys: str):
    """(keys, dim, val) of a vector column, rounded. A nudge below the last digit makes ties fall one way on every engine."""
    cols = list(keys) or ["vid"]
    spread = df.select(*[F.col(keys.get(c, c)).alias(c) for c in cols], F.posexplode(x).alias("dim", "val"))
    return spread.select(*cols, F.col("dim").cast("long").alias("dim"), (F.round(F.col("val") + F.lit(1e-7), digits) + F.lit(0.0)).alias("val"))


def xavier(n_in: int, n_out: int, seed: int) -> list[list[float]]:
    """Start weights for training, from a seeded generator."""
    import numpy as np

    bound = math.sqrt(6 / (n_in + n_out))
    return np.random.default_rng(seed).uniform(-bound, bound, (n_in, n_out)).tolist()
