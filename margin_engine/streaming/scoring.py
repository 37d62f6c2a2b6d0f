"""Models over streams.

Scoring keeps no state: the margin is a projection of the stream. Outlier rates are
windowed aggregates with a watermark; per-user running means are a keyed state with
a timeout; a class reservoir is the mergeable bottom of a hash order, kept per class.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def windowed_rate(scored: DataFrame, width: str, slide: str | None = None, late: str = "1 day", ts: str = "ts", by: str = "event_type") -> DataFrame:
    """(by, start, end, n, outliers): counts of negative margins per window; batch or stream."""
    scored = scored.withColumn(ts, F.col(ts).cast("timestamp"))
    source = scored.withWatermark(ts, late) if scored.isStreaming else scored
    w = F.window(ts, width, slide) if slide else F.window(ts, width)
    rate = source.groupBy(by, w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("margin") < 0).cast("bigint")).alias("outliers"))
    return rate.select(by, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "outliers")


def without_repeats(stream: DataFrame, ids: list[str], late: str = "1 day", ts: str = "ts") -> DataFrame:
    """Exact redeliveries within the watermark go."""
    return stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late).dropDuplicatesWithinWatermark(ids) if stream.isStreaming else stream.dropDuplicates(ids)


def running_means(scored: DataFrame, key: str = "user_id", alert_below: float = 0.0) -> DataFrame:
    """(key, n, mean, alert): per-key running mean of the margin, updated per micro-batch."""

    def update(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        for t in frames:
            n, total = n + len(t), total + float(t["margin"].sum())
        state.update((n, total))
        mean = total / n if n else 0.0
        yield pd.DataFrame({key: [k[0]], "n": [n], "mean": [mean], "alert": [mean < alert_below]})

    return scored.select(key, "margin").groupBy(key).applyInPandasWithState(update, f"{key} bigint, n bigint, mean double, alert boolean", "n bigint, total double", "update", GroupStateTimeout.NoTimeout)


def reservoir(stream: DataFrame, y: str, ids: list[str], most: int, salt: str = "strat") -> DataFrame:
    """Per class the ``most`` least hash keys so far: the same rows that a batch sample of all data has."""
    from margin_engine.functions.hashing import order_key

    keyed = stream.select(F.col(y).cast("string").alias("y"), F.concat_ws("|", order_key(salt, *ids), *[F.col(i).cast("string") for i in ids]).alias("k"))

    def update(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = set(state.get[0]) if state.exists else set()
        for t in frames:
            held |= set(t["k"])
            held = set(sorted(held)[:most])
        kept = sorted(held)
        state.update((kept,))
        yield pd.DataFrame({"y": [k[0]] * len(kept), "k": kept})

    return keyed.groupBy("y").applyInPandasWithState(update, "y string, k string", "held array<string>", "update", GroupStateTimeout.NoTimeout)


def score_with_latest(stream: DataFrame, latest: Callable[[], Callable[[DataFrame], DataFrame]], sink: Callable[[DataFrame, int], None]):
    """A writer that loads the newest model for every micro-batch (hot swap)."""

    def each(batch: DataFrame, number: int) -> None:
        sink(latest()(batch), number)

    return stream.writeStream.foreachBatch(each)
