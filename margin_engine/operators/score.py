"""Scoring: models as columns, SQL functions and Arrow blocks.

Linear models fold their scaling into the coefficients and become one expression of
the columns they use (``linear_expression``), a SQL function (``register_linear``), or,
for sparse rows, a fold over non-zeros. Kernel models travel as one block of support
vectors, whose number active learning bounds, and are applied batch by batch without
a shuffle.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: An expression of more terms leaves the range in which generated code is fast.
MOST_TERMS = 30


def fold_scaling(weights: dict[str, float], bias: float, stats: dict[str, tuple[float, float]]) -> tuple[dict[str, float], float]:
    """Coefficients on raw columns: w / scale, and the shifts moved into the bias; zero weights go."""
    raw = {c: w / stats[c][1] for c, w in weights.items() if w != 0.0}
    return raw, bias - sum(w * stats[c][0] for c, w in raw.items())


def linear_expression(weights: dict[str, float], bias: float, missing: dict[str, float] | None = None) -> Column:
    """bias + sum of weight * column; a missing number counts as ``missing[column]`` (the training mean) or 0."""
    out = F.lit(float(bias))
    for c, w in weights.items():
        out = out + F.lit(float(w)) * F.coalesce(F.col(c).cast("double"), F.lit(float((missing or {}).get(c, 0.0))))
    return out


def linear_sql(weights: dict[str, float], bias: float) -> str:
    return " + ".join([f"CAST({float(bias)!r} AS DOUBLE)", *[f"CAST({float(w)!r} AS DOUBLE) * `{c}`" for c, w in weights.items()]])


def register_linear(spark: SparkSession, name: str, weights: dict[str, float], bias: float, calibration: tuple[float, float] | None = None) -> None:
    """SQL functions margin_<name>, predict_<name> (and probability_<name>), which Catalyst inlines."""
    if len(weights) > MOST_TERMS:
        raise ValueError(f"{len(weights)} terms are too many for one expression; score sparse rows with sparse_margin")
    args = ", ".join(f"`{c}` DOUBLE" for c in weights)
    body = linear_sql(weights, bias)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION margin_{name}({args}) RETURNS DOUBLE RETURN {body}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION predict_{name}({args}) RETURNS INT RETURN CASE WHEN {body} >= 0 THEN 1 ELSE -1 END")
    if calibration:
        a, b = calibration
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION probability_{name}({args}) RETURNS DOUBLE RETURN 1 / (1 + EXP({float(a)!r}D * ({body}) + {float(b)!r}D))")


def sparse_margin(idx: Column, val: Column, weights: list[float], bias: float) -> Column:
    from margin_engine.functions.kernels import sparse_linear

    return sparse_linear(idx, val, weights) + F.lit(float(bias))


def dense_margin(x: Column, weights: list[float], bias: float) -> Column:
    """Over an array column, place by place (for few places)."""
    out = F.lit(float(bias))
    for j, w in enumerate(weights):
        if w:
            out = out + F.lit(float(w)) * F.coalesce(F.get(x, F.lit(j)), F.lit(0.0))
    return out


def kernel_margins(df: DataFrame, vectors: np.ndarray, coefficients: np.ndarray, bias: np.ndarray | float, kernel: str = "gaussian", sigma: float = 1.0, x: str = "x", out: str = "margin", budget: int = 64 << 20, unpack=None) -> DataFrame:
    """``df`` with the margin of a kernel model (or an array of margins, one per class).

    A pandas UDF over Arrow batches: one matrix product per batch, cut so that no block
    exceeds ``budget`` bytes. ``unpack`` makes dense rows of a block of packed ones.
    """
    coefficients = np.atleast_2d(np.asarray(coefficients, float).T).T
    biases = np.atleast_1d(np.asarray(bias, float))
    norms = (vectors * vectors).sum(1)
    step = max(1, budget // (8 * max(1, len(vectors))))
    many = coefficients.shape[1] > 1

    def run(values: pd.Series) -> pd.Series:
        rows = np.array(values.tolist(), dtype=float).reshape(len(values), -1) if len(values) else np.zeros((0, vectors.shape[1]))
        made = []
        for a in range(0, len(rows), step):
            r = rows[a : a + step] if unpack is None else unpack(rows[a : a + step])
            k = r @ vectors.T
            if kernel == "gaussian":
                k = np.exp(-np.maximum((r * r).sum(1)[:, None] + norms[None, :] - 2 * k, 0.0) / (2 * sigma**2))
            made.append(k @ coefficients + biases)
        m = np.vstack(made) if made else np.zeros((0, len(biases)))
        return pd.Series(list(m)) if many else pd.Series(m[:, 0])

    score = F.pandas_udf(run, "array<double>" if many else "double")
    return df.withColumn(out, score(F.col(x)))


def probability(margin: Column, a: float, b: float) -> Column:
    return 1 / (1 + F.exp(F.lit(float(a)) * margin + F.lit(float(b))))


def implied_bounds(weights: dict[str, float], bias: float, ranges: dict[str, tuple[float, float]], threshold: float) -> Column:
    """Single-column conditions that ``margin > threshold`` implies, given each column's range.

    They are redundant, but unlike the margin itself they reach the Parquet scan and skip row groups.
    """
    out = F.lit(True)
    best = {c: max(w * ranges[c][0], w * ranges[c][1]) for c, w in weights.items()}
    for c, w in weights.items():
        rest = bias + sum(v for k, v in best.items() if k != c)
        limit = (threshold - rest) / w if w else None
        if limit is not None:
            out = out & ((F.col(c) >= limit) if w > 0 else (F.col(c) <= limit))
    return out


def margin_filter(df: DataFrame, weights: dict[str, float], bias: float, ranges: dict[str, tuple[float, float]], threshold: float = 0.0) -> DataFrame:
    """Rows whose margin exceeds the threshold, with the implied bounds pushed to the scan."""
    return df.where(implied_bounds(weights, bias, ranges, threshold)).where(linear_expression(weights, bias) > threshold)


def prediction_set(margins: Column, labels: list, n: int) -> Column:
    """The n best labels with their margins, best first, from an array of margins."""
    pairs = F.zip_with(margins, F.array(*[F.lit(v) for v in labels]), lambda m, v: F.struct((-m).alias("o"), v.alias("label")))
    return F.transform(F.slice(F.array_sort(pairs), 1, n), lambda e: F.struct(e["label"].alias("label"), (-e["o"]).alias("margin")))
