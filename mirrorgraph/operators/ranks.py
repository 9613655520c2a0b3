"""A global rank without a single-task sort."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import stage


def global_rank(df: DataFrame, keys: list[Column], name: str = "rank") -> DataFrame:
    """df with ranks gapless from 0 in the order of keys (a total order, or equal rows tie arbitrarily).

    Rows are dealt by range and sorted within their ranges; a written table keeps each row's range and place, and the
    ranges' sizes, as many numbers as there are partitions, give each range its first rank. No number of ranges is asked for,
    so that few rows are not written as many files."""
    ordered = df.repartitionByRange(*keys).sortWithinPartitions(*keys)
    at = F.monotonically_increasing_id()
    placed = stage(ordered.withColumn("__range", F.shiftright(at, 33)).withColumn("__place", at.bitwiseAND((1 << 33) - 1)), "ranked")
    sizes = placed.groupBy("__range").count()
    before = sizes.select("__range", (F.sum("count").over(Window.orderBy("__range")) - F.col("count")).alias("__before"))
    joined = placed.join(F.broadcast(before), "__range")  # one row per partition
    return joined.withColumn(name, F.col("__before") + F.col("__place")).drop("__range", "__place", "__before")
