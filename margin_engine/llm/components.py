"""Connected components of an edge table by label spreading with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from margin_engine.llm.shared import cut, drop


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of ``edges`` (a, b); component is the least node reachable.

    Each round takes the least label among a node and its neighbours, then the label of
    that label, so the rounds grow with the logarithm of a component's width. The
    labels of a round are written before the next one reads them; only counts reach
    the driver. An empty edge table gives an empty result.
    """
    both = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct())
    moved = cut(both.groupBy(F.col("a").alias("node")).agg(F.lit(None).cast("bigint").alias("was"), F.least(F.min("b"), F.first("a")).alias("component")))
    while True:
        held, labels = moved, moved.select("node", "component")
        seen = both.join(labels.select(F.col("node").alias("b"), F.col("component").alias("near")), "b").groupBy(F.col("a").alias("node")).agg(F.min("near").alias("near"))
        least = labels.join(seen, "node", "left").select("node", F.col("component").alias("was"), F.least("component", F.coalesce("near", "component")).alias("to"))
        jump = labels.select(F.col("node").alias("to"), F.col("component").alias("further"))
        moved = cut(least.join(jump, "to", "left").select("node", "was", F.least("to", F.coalesce("further", "to")).alias("component")))
        drop(held)
        if moved.where("was <> component").isEmpty():
            drop(both)
            return moved.select("node", "component")
