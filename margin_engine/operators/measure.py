"""Accuracy and cost measures as aggregates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def accuracy(df: DataFrame, y: str = "y", predicted: str = "predicted") -> DataFrame:
    return df.agg((100 * F.avg((F.col(y) == F.col(predicted)).cast("double"))).alias("percent_correct"))


def rmse(df: DataFrame, y: str = "y", f: str = "f") -> DataFrame:
    return df.agg(F.sqrt(F.avg(F.pow(F.col(y) - F.col(f), 2))).alias("rmse"))


def mae(df: DataFrame, y: str = "y", f: str = "f") -> DataFrame:
    return df.agg(F.avg(F.abs(F.col(y) - F.col(f))).alias("mae"))


def eps_loss(y: Column, f: Column, epsilon: float) -> Column:
    return F.greatest(F.lit(0.0), F.abs(y - f) - F.lit(epsilon))


def auc_exact(df: DataFrame, y: str = "y", margin: str = "margin") -> DataFrame:
    """Area under the curve by rank sums over distinct margins; ties share their ranks.

    Margins are grouped first, so the window holds one row per distinct margin; use
    ``auc_binned`` where those are many.
    """
    per = df.groupBy(margin).agg(F.sum((F.col(y) == 1).cast("bigint")).alias("p"), F.sum((F.col(y) != 1).cast("bigint")).alias("q"))
    below = F.coalesce(F.sum("q").over(Window.orderBy(margin).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    wins = per.withColumn("wins", F.col("p") * (below + F.col("q") / 2))
    return wins.agg((F.sum("wins") / (F.sum("p") * F.sum("q"))).alias("auc"))


def auc_binned(df: DataFrame, low: float, high: float, bins: int = 10_000, y: str = "y", margin: str = "margin") -> DataFrame:
    """The same over ``bins`` margin intervals: bounded state at any number of rows."""
    at = F.least(F.greatest(F.floor((F.col(margin) - low) / ((high - low) / bins)), F.lit(0)), F.lit(bins - 1))
    return auc_exact(df.select(at.alias(margin), y), y, margin)


def roc_points(df: DataFrame, y: str = "y", margin: str = "margin") -> DataFrame:
    """(margin, tp, fp): cumulative counts from the highest margin down."""
    per = df.groupBy(margin).agg(F.sum((F.col(y) == 1).cast("bigint")).alias("p"), F.sum((F.col(y) != 1).cast("bigint")).alias("q"))
    over = Window.orderBy(F.col(margin).desc()).rowsBetween(Window.unboundedPreceding, 0)
    return per.select(margin, F.sum("p").over(over).alias("tp"), F.sum("q").over(over).alias("fp"))


def confusion(df: DataFrame, y: str = "y", predicted: str = "predicted") -> DataFrame:
    return df.groupBy(y, predicted).agg(F.count(F.lit(1)).alias("n"))


def recall(df: DataFrame, y: str = "y", predicted: str = "predicted") -> DataFrame:
    return df.groupBy(y).agg(F.avg((F.col(y) == F.col(predicted)).cast("double")).alias("recall"))


def balanced_accuracy(df: DataFrame, y: str = "y", predicted: str = "predicted") -> DataFrame:
    return recall(df, y, predicted).agg(F.avg("recall").alias("balanced_accuracy"))


def violation(y: Column, margin: Column, state: Column) -> Column:
    """Distance from the optimality condition of a classification record; state: 'lower', 'upper' or 'free' multiplier."""
    m = y * margin
    return F.when(state == "lower", F.greatest(F.lit(0.0), 1 - m)).when(state == "upper", F.greatest(F.lit(0.0), m - 1)).otherwise(F.abs(1 - m))


def violation_summary(df: DataFrame, column: str = "violation", tol: float = 1e-3) -> DataFrame:
    return df.agg(F.avg(column).alias("mean_violation"), F.max(column).alias("max_violation"), F.count_if(F.col(column) > tol).alias("violators"))


def outlier_rate(df: DataFrame, margin: str = "margin") -> DataFrame:
    return df.agg(F.avg((F.col(margin) < 0).cast("double")).alias("outlier_rate"))
