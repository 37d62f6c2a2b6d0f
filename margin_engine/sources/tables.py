"""Readers and sinks.

Reading is lazy and columnar: filters and projections of the caller reach the
Parquet scan. Formats other than Parquet take an explicit schema, so no pass over
the data infers one.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

#: Star-schema and training-data tables by name.
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_as(spark: SparkSession, path: str, form: str, schema: StructType | str, **options: str) -> DataFrame:
    """CSV, JSON, ORC, text or JDBC with a declared schema."""
    reader = spark.read.format(form).options(**options)
    return reader.load() if form == "jdbc" else reader.schema(schema).load(path)


def views(spark: SparkSession, sf_dir: str, *names: str) -> None:
    """Register tables as views, for SQL over several of them."""
    for name in names or TABLES:
        read(spark, sf_dir, name).createOrReplaceTempView(name)


def slice_view(spark: SparkSession, df: DataFrame, name: str, condition: str) -> DataFrame:
    """A named slice of a source: no rows are copied, the condition is pushed to the scan."""
    df.where(condition).createOrReplaceTempView(name)
    return spark.table(name)


def write_scores(df: DataFrame, path: str, cluster_by: str | None = None, partition_by: list[str] | None = None) -> None:
    """Persist predictions; sorting within files by the score makes its row groups skippable."""
    out = df.sortWithinPartitions(cluster_by) if cluster_by else df
    writer = out.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def work_folder(spark: SparkSession, name: str) -> str:
    """A new folder below the cluster's shared one; a temporary one only where all tasks run in this process and none is set."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        shared = tempfile.mkdtemp(prefix="margin-work-")
    return f"{shared.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def discard(df: DataFrame) -> None:
    """Run a frame to its end without keeping rows (for timing)."""
    df.write.format("noop").mode("overwrite").save()
