"""Bounded samples: random, stratified by label or by target interval, pools, splits.

A sample is the bottom of a hash order, which merges: a partition keeps its least keys
per stratum, and the least of those are the whole's. So one pass with unknown counts and
two passes with known ones choose the same rows, whatever the partitioning.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from margin_engine.functions.hashing import order_key


def fill_quotas(counts: dict, total: int, cap: int | None = None) -> dict:
    """Water filling: equal quotas, shortages raise the others, none above ``cap`` or its count."""
    cap = total if cap is None else cap
    held = {k: min(n, cap) for k, n in counts.items()}
    room = min(total, sum(held.values()))
    order = sorted(held, key=lambda k: (held[k], str(k)))
    out: dict = {}
    for i, k in enumerate(order):
        level = room // (len(order) - i)
        out[k] = min(held[k], level)
        room -= out[k]
    for k in sorted(held, key=str):  # the few units that are left
        if room and out[k] < held[k]:
            out[k] += 1
            room -= 1
    return out


def quota_table(counts: DataFrame, key: str, n: str, total: int, cap: int) -> DataFrame:
    """The same level in closed form over a table of counts (for very many strata)."""
    held = counts.withColumn("held", F.least(F.col(n), F.lit(cap)).cast("bigint"))
    up = Window.orderBy("held", key)
    lifted = held.withColumn("k", F.count(F.lit(1)).over(Window.partitionBy())).withColumn("at", F.row_number().over(up)).withColumn("before", F.coalesce(F.sum("held").over(up.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    level = F.floor((F.lit(total) - F.col("before")) / (F.col("k") - F.col("at") + 1))
    lifted = lifted.withColumn("level", F.min(F.when(level <= F.col("held"), level)).over(Window.partitionBy()))
    return lifted.select(key, n, F.when(F.col("level").isNull(), F.col("held")).otherwise(F.least("held", "level")).cast("bigint").alias("quota"))


def bottom(df: DataFrame, by: list[str], most: int, salt: str, ids: list[str], mode: str = "portable") -> DataFrame:
    """The ``most`` least rows of the hash order per group, with their rank.

    The rank filter sits directly above the window, so Spark prunes each partition to
    ``most`` rows per group before the shuffle (if the session's group limit allows for it).
    """
    key = order_key(salt, *ids, mode=mode)
    over = Window.partitionBy(*by).orderBy("hash_key", *ids)
    return df.withColumn("hash_key", key).withColumn("rank", F.row_number().over(over)).where(F.col("rank") <= most).drop("hash_key")


#: Samples above this size are cut by hash prefix, so that no task holds them whole.
MERGED_ROWS = 10_000


def random_sample(df: DataFrame, size: int, salt: str, ids: list[str], mode: str = "portable") -> DataFrame:
    """``size`` rows in hash order: per-partition top-k, then one merge.

    For a large sample the rows of every hash prefix are counted first. Prefixes below the one in which the ``size``-th
    row lies are taken whole and only that one is ranked, so the sample stays dealt out. The rows are the same, in no order.
    """
    key = order_key(salt, *ids, mode=mode)
    if size > MERGED_ROWS and mode == "portable":
        prefix, before, last = F.substring(key, 1, 3), 0, None
        for r in sorted(df.groupBy(prefix.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect(), key=lambda r: r["p"]):
            before, last = before + (last["n"] if last else 0), r
            if before + r["n"] >= size:
                break
        if last is not None:
            near = df.withColumn("hash_key", key).withColumn("hash_prefix", prefix).where(F.col("hash_prefix") <= last["p"])
            over = Window.partitionBy("hash_prefix").orderBy("hash_key", *ids)
            return near.withColumn("hash_rank", F.row_number().over(over)).where((F.col("hash_prefix") < last["p"]) | (F.col("hash_rank") <= size - before)).drop("hash_key", "hash_prefix", "hash_rank")
    return df.orderBy(key, *ids).limit(size)


def stratified(df: DataFrame, y: str, ids: list[str], total: int = 500_000, per_value: int = 50_000, salt: str = "strat", mode: str = "portable", hard_cap: bool = True) -> DataFrame:
    """As balanced as possible over the values of ``y``: at most ``total`` rows and ``per_value`` per value.

    Counts come from one partial aggregation; then a threshold on the hash leaves about the
    quota (with headroom) of every value before the exact rank, so no stratum, however
    hot, meets in one task.
    """
    counts = {r[y]: r["n"] for r in df.groupBy(y).agg(F.count(F.lit(1)).alias("n")).collect()}
    quotas = fill_quotas(counts, total, per_value if hard_cap else total)
    spark = df.sparkSession
    kind = dict(df.dtypes)[y]
    rows = [(k, quotas[k], min(1.0, (quotas[k] + 10 * quotas[k] ** 0.5 + 20) / max(1, counts[k]))) for k in counts]
    table = spark.createDataFrame(rows, f"of {kind}, quota bigint, share double")
    joined = df.join(F.broadcast(table), F.col(y).eqNullSafe(F.col("of"))).drop("of")
    if mode == "portable":
        unit = F.conv(F.substring(order_key(salt, *ids), 1, 8), 16, 10).cast("double") / float(1 << 32)
    else:
        unit = (F.xxhash64(F.lit(salt), *ids).cast("double") + float(1 << 63)) / float(1 << 64)
    near = joined.where(unit <= F.col("share") + 1e-9)
    key = order_key(salt, *ids, mode=mode)
    over = Window.partitionBy(y).orderBy("hash_key", *ids)
    return near.withColumn("hash_key", key).withColumn("rank", F.row_number().over(over)).where("rank <= quota").drop("hash_key", "quota", "share")


def stratified_one_pass(df: DataFrame, y: str, ids: list[str], total: int = 500_000, per_value: int = 50_000, salt: str = "strat", mode: str = "portable") -> DataFrame:
    """The same rows without knowing any count beforehand: keep ``per_value`` per value, then fill quotas."""
    kept = bottom(df.withColumn("seen", F.lit(1)), [y], min(per_value, total), salt, ids, mode).drop("seen").persist()
    counts = {r[y]: r["n"] for r in kept.groupBy(y).agg(F.count(F.lit(1)).alias("n")).collect()}
    quotas = fill_quotas(counts, total, per_value)
    if not quotas:
        return kept
    table = df.sparkSession.createDataFrame(list(quotas.items()), f"of {dict(df.dtypes)[y]}, quota bigint")
    return kept.join(F.broadcast(table), F.col(y).eqNullSafe(F.col("of"))).where("rank <= quota").drop("of", "quota")


def interval_of(v: F.Column, low: F.Column, high: F.Column, bins: int = 20) -> F.Column:
    """Equal-width interval of a value; the maximum belongs to the last one."""
    width = (high - low) / bins
    return F.when(width == 0, F.lit(0)).otherwise(F.least(F.floor((v - low) / width), F.lit(bins - 1))).cast("int")


def stratified_regression(df: DataFrame, y: str, ids: list[str], size: int, initial: int | None = 500_000, bins: int = 20, salt: str = "reg", mode: str = "portable") -> DataFrame:
    """Equal quotas over equal-width target intervals of an initial random sample, or of all rows if ``initial`` is None; adds ``bin``.

    Only the initial sample is kept in between, and every partition is cut to the greatest quota before an interval's rows meet.
    """
    if initial is not None:
        df = random_sample(df, initial, salt, ids, mode).persist()
    low, high = df.agg(F.min(y), F.max(y)).first()
    kind = dict(df.dtypes)[y]
    binned = df.withColumn("bin", interval_of(F.col(y), F.lit(low).cast(kind), F.lit(high).cast(kind), bins))
    counts = {r["bin"]: r["n"] for r in binned.groupBy("bin").agg(F.count(F.lit(1)).alias("n")).collect()}
    quotas = fill_quotas(counts, size)
    if not quotas:
        return binned.withColumn("rank", F.lit(0))
    table = df.sparkSession.createDataFrame(list(quotas.items()), "of int, quota bigint")
    kept = bottom(binned, ["bin"], max(quotas.values()), salt, ids, mode)
    return kept.join(F.broadcast(table), F.col("bin").eqNullSafe(F.col("of"))).where("rank <= quota").drop("of", "quota")


def pool_binary(sample: DataFrame, y: str, ids: list[str], size: int = 10_000, salt: str = "pool", mode: str = "portable") -> DataFrame:
    """Half of the pool from each side; what one side lacks the other fills."""
    return stratified(sample, y, ids, size, size, salt, mode, hard_cap=False)


def pool_one_vs_all(sample: DataFrame, y: str, positive, ids: list[str], size: int = 10_000, salt: str = "pool", mode: str = "portable") -> DataFrame:
    """Half positives; the counterexamples balanced over the other values. Adds ``target`` (+1, -1)."""
    counts = {r[y]: r["n"] for r in sample.groupBy(y).agg(F.count(F.lit(1)).alias("n")).collect()}
    pos = counts.pop(positive, 0)
    half = fill_quotas({"p": pos, "q": sum(counts.values())}, size)
    quotas = fill_quotas(counts, half["q"]) | {positive: half["p"]}
    table = sample.sparkSession.createDataFrame(list(quotas.items()), f"of {dict(sample.dtypes)[y]}, quota bigint")
    over = Window.partitionBy(y).orderBy(order_key(salt, *ids, mode=mode), *ids)
    ranked = sample.withColumn("rank", F.row_number().over(over)).join(F.broadcast(table), F.col(y) == F.col("of")).where("rank <= quota").drop("of", "quota")
    return ranked.withColumn("target", F.when(F.col(y) == F.lit(positive), 1).otherwise(-1))
