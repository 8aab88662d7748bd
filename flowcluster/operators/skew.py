"""Joins with hub keys apart."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of the right side's hub part up to which it is broadcast.
BROADCAST_ROWS = 5_000_000


def hub_join(left: DataFrame, right: DataFrame, key: str, hubs: DataFrame, how: str = "inner") -> DataFrame:
    """Join on ``key``: rows with a hub key meet the right side's hub rows by broadcast, the rest by shuffle.

    The hub part is broadcast after a count of the hubs; above BROADCAST_ROWS all rows are joined by
    shuffle, where Spark splits skewed partitions. ``right`` has one row for each key.
    """
    if hubs.count() > BROADCAST_ROWS:
        return left.join(right, key, how)
    marked = left.join(F.broadcast(hubs.select(key, F.lit(True).alias("_hub"))), key, "left")
    few = right.join(F.broadcast(hubs.select(key)), key, "left_semi")
    many = right.join(F.broadcast(hubs.select(key)), key, "left_anti")
    hub_side = marked.where("_hub").drop("_hub").join(F.broadcast(few), key, how)
    return hub_side.unionByName(marked.where("_hub is null").drop("_hub").join(many, key, how))
