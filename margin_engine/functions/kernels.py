"""Kernels and vector arithmetic on array<double> columns (built-in functions only)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _sum(parts: Column) -> Column:
    return F.aggregate(parts, F.lit(0.0), lambda acc, v: acc + v)


def linear(a: Column, b: Column) -> Column:
    """Inner product; arrays of unlike lengths are an error in the data and give null."""
    return _sum(F.zip_with(a, b, lambda x, y: x * y))


def squared_distance(a: Column, b: Column) -> Column:
    return _sum(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)))


def distance(a: Column, b: Column) -> Column:
    return F.sqrt(squared_distance(a, b))


def gaussian(a: Column, b: Column, sigma: float | Column) -> Column:
    s = F.lit(sigma) if isinstance(sigma, (int, float)) else sigma
    return F.exp(-squared_distance(a, b) / (2 * s * s))


def polynomial(a: Column, b: Column, degree: int = 2, shift: float = 1.0) -> Column:
    return F.pow(linear(a, b) + F.lit(shift), F.lit(degree))


def sigmoid(a: Column, b: Column, slope: float = 1.0, shift: float = 0.0) -> Column:
    return F.tanh(F.lit(slope) * linear(a, b) + F.lit(shift))


def norm(a: Column) -> Column:
    return F.sqrt(_sum(F.transform(a, lambda x: x * x)))


def unit(a: Column) -> Column:
    """The vector over its norm; the zero vector stays as it is."""
    return F.element_at(F.transform(F.array(norm(a)), lambda n: F.when(n > 0, F.transform(a, lambda x: x / n)).otherwise(a)), 1)


def sparse_linear(idx: Column, val: Column, weights: list[float]) -> Column:
    """Inner product of a sparse row (0-based places, values) and a literal weight array."""
    w = F.array(*[F.lit(float(x)) for x in weights])
    return _sum(F.zip_with(idx, val, lambda i, v: F.coalesce(F.get(w, i), F.lit(0.0)) * v))
