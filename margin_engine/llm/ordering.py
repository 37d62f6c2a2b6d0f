"""Neighbours in a global order without one global sort task."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from margin_engine.llm.shared import cut

BUCKET_ROWS = 150
MOST_BUCKETS = 1 << 16


def _place(col: Column, bounds: list[int]) -> Column:
    """How many of the ascending ``bounds`` are <= col, by a search of two levels."""
    if not bounds:
        return F.lit(0)
    step = max(1, math.isqrt(len(bounds)))
    rows = [bounds[i : i + step] for i in range(0, len(bounds), step)]
    firsts = F.array(*[F.lit(r[0]) for r in rows])
    count = lambda arr: F.size(F.filter(arr, lambda b: b <= col))
    row = F.greatest(count(firsts) - 1, F.lit(0))
    table = F.array(*[F.array(*[F.lit(b) for b in r]) for r in rows])
    return row * step + count(F.element_at(table, row + 1))


def with_next(docs: DataFrame, key: str, ties: list[Column]) -> tuple[DataFrame, Window]:
    """``docs`` dealt into ranges of ``key``, with ``ghost`` rows that close each range.

    Returns (rows, window): over the window, ``lead(...)`` of a row that is no ghost is
    the next row's value in ascending ``key`` (nulls last), and after the last row the
    first row's. Ranges come from quantiles of the key, so their sizes follow the rows
    and not the key's distribution. Exactly one shuffle of the rows; besides it only
    the key column is read (twice), and the driver holds one number per range.
    """
    n = docs.count()
    k = min(MOST_BUCKETS, max(1, -(-n // BUCKET_ROWS)))
    shares = [i / k for i in range(1, k)]
    found = docs.select(F.percentile_approx(key, shares, max(10_000, 4 * k))).first()[0] if shares else []
    bounds = sorted({int(b) for b in found or []})
    bucket = F.when(F.col(key).isNull(), F.lit(len(bounds))).otherwise(_place(F.col(key), bounds)).cast("int")
    lowest = docs.select(F.col(key), bucket.alias("bucket")).groupBy("bucket").agg(F.min(key).alias("low")).orderBy("bucket").collect()
    filled = [r["bucket"] for r in lowest]
    before = [(r["low"], filled[i - 1], int(i == 0)) for i, r in enumerate(lowest)]
    closing = docs.sparkSession.createDataFrame(before, f"low {dict(docs.dtypes)[key]}, into int, wraps int")
    here = docs.withColumn("bucket", bucket)
    copies = here.join(F.broadcast(closing), F.col(key).eqNullSafe(F.col("low")), "left")
    real = F.struct(F.col("bucket").alias("bucket"), F.lit(0).alias("ghost"))
    ghost = F.struct(F.col("into").alias("bucket"), (F.lit(1) + F.col("wraps")).alias("ghost"))
    dealt = copies.withColumn("deal", F.explode(F.when(F.col("into").isNull(), F.array(real)).otherwise(F.array(real, ghost))))
    rows = dealt.drop("bucket", "low", "into", "wraps").select("*", "deal.*").drop("deal")
    rows = rows.repartition("bucket")
    order = Window.partitionBy("bucket").orderBy("ghost", F.col(key).asc_nulls_last(), *ties)
    return rows, order


def in_parts(df: DataFrame, keys: list[str]) -> DataFrame:
    """``df``, written, with ``part``: the number of its range of ``keys``, so that ranges can be worked on alone and joined by their few sums."""
    return cut(df.repartitionByRange(*keys).withColumn("part", F.spark_partition_id()))


def running(df: DataFrame, keys: list[str], weight: str, segment: str | None = None) -> DataFrame:
    """``df`` with ``before``: the sum of ``weight`` over the earlier rows in order of ``keys``, and of the same ``segment``, if given.

    ``keys`` must be unique and begin with ``segment``. Every range of keys is summed on its own; only segments
    that reach over several ranges (two at most begin or end in each) need the sums of others.
    """
    parts = in_parts(df if segment else df.withColumn("every", F.lit(0)), keys if segment else ["every", *keys])
    by = segment or "every"
    inside = Window.partitionBy("part", by).orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    ends = parts.groupBy("part").agg(F.array_distinct(F.array(F.min(by), F.max(by))).alias("e")).select(F.explode("e").alias(by)).distinct()
    sums = parts.join(F.broadcast(ends), by).groupBy(by, "part").agg(F.sum(weight).alias("w"))
    earlier = Window.partitionBy(by).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(by, "part", F.sum("w").over(earlier).alias("offset")).where("offset is not null")
    own = parts.withColumn("inside", F.sum(weight).over(inside)).join(F.broadcast(offsets), [by, "part"], "left")
    return own.withColumn("before", F.coalesce("inside", F.lit(0)) + F.coalesce("offset", F.lit(0))).drop("part", "inside", "offset", *([] if segment else ["every"]))
