"""Data-driven parameter estimates from small repeatable samples.

``order='desc'`` takes the nearest-rank position of the descending list, so the 90 %
position is a value that 90 % of the list reach; ``'asc'`` is the other reading.
All sums and ranks are over bounded samples; the data is scanned once per sample.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from margin_engine.functions.hashing import order_key
from margin_engine.functions.kernels import distance, gaussian, linear
from margin_engine.operators import dual as dl
from margin_engine.operators.sample import bottom


def percentile(values: DataFrame, value: str, tie: str, pct: float = 0.9, order: str = "desc") -> DataFrame:
    """One row: the value at position ceil(pct * count) of the ordered list."""
    by = F.col(value).desc() if order == "desc" else F.col(value).asc()
    ranked = values.withColumn("at", F.row_number().over(Window.orderBy(by, tie))).withColumn("n", F.count(F.lit(1)).over(Window.partitionBy()))
    return ranked.where(F.col("at") == F.ceil(F.lit(pct) * F.col("n"))).select(F.col(value).alias("estimate"))


def kernel_column(a: Column, b: Column, kernel: str, sigma: float | None) -> Column:
    return linear(a, b) if kernel == "linear" else gaussian(a, b, sigma)


def complexity_detail(df: DataFrame, kernel: str, sigma: float | None = None, per_class: int = 30, salt: str = "cest") -> DataFrame:
    """(row_id, y, g, noisy, candidate) for a few records per class.

    With every multiplier at its bound and no bias, a record's value per unit of the
    factor is ``g``; the factor that puts it on its margin is 1 / abs(g). Records on
    the wrong side count in all sums and give no candidate.
    """
    s = bottom(df.select("row_id", "x", "y"), ["y"], per_class, salt, ["row_id"]).drop("rank")
    other = s.select(F.col("x").alias("ox"), F.col("y").alias("oy"))
    g = s.crossJoin(F.broadcast(other)).groupBy("row_id", "y").agg(F.sum(F.col("oy") * kernel_column(F.col("ox"), F.col("x"), kernel, sigma)).alias("g"))
    noisy = F.col("y") * F.col("g") <= 0
    return g.select("row_id", "y", "g", noisy.alias("noisy"), F.when(~noisy, 1 / F.abs("g")).alias("candidate"))


def complexity(df: DataFrame, kernel: str, sigma: float | None = None, per_class: int = 30, pct: float = 0.9, order: str = "desc", salt: str = "cest") -> DataFrame:
    """One row: the complexity factor for classification (1.0 if every record is noisy)."""
    found = percentile(complexity_detail(df, kernel, sigma, per_class, salt).where("candidate is not null"), "candidate", "row_id", pct, order)
    return found.agg(F.coalesce(F.max("estimate"), F.lit(1.0)).alias("estimate"))


def complexity_regression(df: DataFrame, y: str = "y") -> DataFrame:
    return df.agg((3 * F.stddev_samp(y)).alias("estimate"))


def class_pairs(df: DataFrame, pairs: int = 300, salt: str = "sigma") -> DataFrame:
    """(rank, dist): random positive-negative pairs, aligned by rank in the hash order."""
    s = bottom(df.select("row_id", "x", "y"), ["y"], pairs, salt, ["row_id"])
    a = s.where("y = 1").select("rank", F.col("x").alias("a"))
    b = s.where("y = -1").select("rank", F.col("x").alias("b"))
    return a.join(b, "rank").select("rank", distance(F.col("a"), F.col("b")).alias("dist"))


def record_pairs(df: DataFrame, pairs: int = 300, salt: str = "sigma") -> DataFrame:
    """(rank, dist): random record pairs, the first ``pairs`` of the hash order with the next."""
    key = order_key(salt, "row_id")
    top = df.select("row_id", "x").orderBy(key, "row_id").limit(2 * pairs)
    s = top.withColumn("rank", F.row_number().over(Window.orderBy(order_key(salt, "row_id"), "row_id")))
    a = s.where(F.col("rank") <= pairs).select("rank", F.col("x").alias("a"))
    b = s.where(F.col("rank") > pairs).select((F.col("rank") - pairs).alias("rank"), F.col("x").alias("b"))
    return a.join(b, "rank").select("rank", distance(F.col("a"), F.col("b")).alias("dist"))


def sigma_classification(df: DataFrame, pairs: int = 300, pct: float = 0.9, order: str = "desc", salt: str = "sigma") -> DataFrame:
    return percentile(class_pairs(df, pairs, salt), "dist", "rank", pct, order)


def sigma_regression(df: DataFrame, pairs: int = 300, pct: float = 0.9, order: str = "desc", salt: str = "sigma") -> DataFrame:
    """Also the choice for one-class models, which have no target."""
    return percentile(record_pairs(df, pairs, salt), "dist", "rank", pct, order)


def sigma_sqrt_d(d: int) -> float:
    """The baseline: the square root of the dimension."""
    return math.sqrt(d)


def kernel_choice(dims: int, threshold: int = 100) -> str:
    """Linear for high dimension (exploded categories and nested keys counted), else Gaussian."""
    return "linear" if dims >= threshold else "gaussian"


def scalar(df: DataFrame, default: float = 1.0) -> float:
    row = df.first()
    return float(row[0]) if row and row[0] else default


def epsilon_search(x: np.ndarray, y: np.ndarray, xv: np.ndarray, yv: np.ndarray, kernel: str, sigma: float, c: float, rounds: int = 8, start: float | None = None, tol: float = 1e-2) -> tuple[float, list[tuple[int, float, float]]]:
    """Insensitivity width: build, measure the mean absolute residual on held-aside rows, go halfway to it; keep the best.

    The first width is 1 % of the target's mean (of its absolute value; of its spread if that is 0).
    Without rows on both sides nothing can be measured: the width is 0 and the trace empty.
    """
    if not len(y) or not len(yv):
        return 0.0, []
    eps = start if start is not None else 0.01 * abs(float(y.mean()))
    if eps <= 1e-12:
        eps = 0.01 * float(y.std()) or 1e-6
    trace = []
    for r in range(rounds):
        k = dl.Kernel(kernel, sigma)
        s = dl.decompose(dl.regression(x, y, c, eps), k, tol=tol * max(1e-9, float(y.std())))
        coef = s.beta[: len(y)] - s.beta[len(y) :]
        used = np.abs(coef) > 1e-12
        f = k.block(xv, x[used]) @ coef[used] + s.bias if used.any() else np.full(len(yv), s.bias)
        residual = float(np.abs(yv - f).mean())
        trace.append((r, eps, residual))
        eps = (eps + residual) / 2
    return min(trace, key=lambda t: (t[2], t[0]))[1], trace


def epsilon_trace(sample: DataFrame, kernel: str, sigma: float, c: float, rounds: int = 8) -> DataFrame:
    """(round, epsilon, residual): the whole search in one grouped task over a sample with a boolean ``held``."""

    def run(t: pd.DataFrame) -> pd.DataFrame:
        t = t.sort_values("row_id")
        x, y, held = np.array(t["x"].tolist(), dtype=float), t["y"].to_numpy(float), t["held"].to_numpy(bool)
        _, trace = epsilon_search(x[~held], y[~held], x[held], y[held], kernel, sigma, c, rounds)
        return pd.DataFrame(trace, columns=["round", "epsilon", "residual"])

    return sample.select("row_id", "x", "y", "held", F.lit(1).alias("one")).groupBy("one").applyInPandas(run, "round int, epsilon double, residual double")


def inside_slack(bias: float) -> float:
    """Added to a one-class margin so that records on the boundary, known up to the solver's tolerance, count as typical."""
    return 1e-3 * abs(bias)


def outlier_rate_search(x: np.ndarray, rate: float, kernel: str, sigma: float, steps: int = 12) -> tuple[float, float, list[tuple[int, float, float]]]:
    """The complexity factor whose share of negative margins on the sample is nearest to ``rate`` (bisection on its logarithm)."""
    n = len(x)
    low, high = math.log(1.0 / n), 0.0
    trace, best = [], (math.inf, 1.0, 0.0)
    for k in range(steps):
        mid = (low + high) / 2
        c = math.exp(mid)
        s = dl.decompose(dl.one_class(x, c), dl.Kernel(kernel, sigma), tol=1e-5)
        share = float((s.margins + inside_slack(s.bias) < 0).mean())
        trace.append((k, c, share))
        best = min(best, (abs(share - rate), c, share))
        if share > rate:  # too many outliers: let single records weigh more
            low = mid
        else:
            high = mid
    return best[1], best[2], trace
