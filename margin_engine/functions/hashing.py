"""Random choices that repeat: order and split by hashes of row ids.

``mode='portable'`` uses md5, which other SQL engines compute alike; ``mode='fast'`` uses
xxhash64. Either order depends on the ids only, never on partitioning or retries.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def order_key(salt: str, *ids: str | Column, mode: str = "portable") -> Column:
    cols = [F.col(i) if isinstance(i, str) else i for i in ids]
    if mode == "fast":
        return F.xxhash64(F.lit(salt), *cols)
    return F.md5(F.concat_ws("|", F.lit(salt), *[c.cast("string") for c in cols]))


def bucket(salt: str, *ids: str | Column, buckets: int = 10) -> Column:
    """An integer in [0, buckets) from the first 8 hex digits of the md5."""
    return F.conv(F.substring(order_key(salt, *ids), 1, 8), 16, 10).cast("bigint") % buckets
