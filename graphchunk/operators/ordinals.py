"""Dense ordinals and running sums over a whole table in key order, without a single-partition window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.storage import materialise


def ranged(df: DataFrame, keys: list[str], partitions: int = 64) -> DataFrame:
    """The table dealt to ranges of the keys; ``_range`` numbers the ranges in key order."""
    return materialise(df.repartitionByRange(partitions, *keys).withColumn("_range", F.spark_partition_id()), "ranged")


def with_prefix(df: DataFrame, keys: list[str], weight: str | None = None, name: str = "ord", partitions: int = 64) -> DataFrame:
    """Adds ``name``: how many rows (or how much ``weight``) come before a row in key order.

    Only one row per range is summed over all ranges; the rest is a window inside a range.
    """
    rows = ranged(df, keys, partitions)
    value = F.col(weight) if weight else F.lit(1).cast("long")
    totals = rows.groupBy("_range").agg(F.sum(value).alias("_t"))
    ahead = Window.partitionBy(F.lit(0)).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("_range", F.coalesce(F.sum("_t").over(ahead), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("_range").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    joined = rows.join(F.broadcast(offsets), "_range")  # as many rows as ranges
    return joined.withColumn(name, (F.col("_before") + F.coalesce(F.sum(value).over(inside), F.lit(0))).cast("long")).drop("_range", "_before")
