"""The vertex mapping: its functions, and placement of one-vertex patterns."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, pad
from .ranks import global_rank


def h(vm: DataFrame, i: int, j: int) -> DataFrame:
    """(src_vid, dst_vid): the function that takes column i's vertices to column j's (columns from 0)."""
    a = vm.where(F.col("col") == i).select("row", F.col("vid").alias("src_vid"))
    return a.join(vm.where(F.col("col") == j).select("row", F.col("vid").alias("dst_vid")), "row").select("src_vid", "dst_vid")


def wide(vm: DataFrame, k: int) -> DataFrame:
    """One row per mapping row, a column c0..c(k-1) per copy."""
    return vm.groupBy("row").pivot("col", list(range(k))).agg(F.first("vid")).select("row", *(F.col(str(i)).alias(f"c{i}") for i in range(k)))


def single_vertex(g: Graph, k: int, order: str = "degree", seed: int = 0) -> DataFrame:
    """The baseline's mapping: every pattern is one vertex, taken by falling degree (or id, or hash), k to a row."""
    if k < 1:
        raise ValueError("k must be at least 1")
    n = g.vertices.count()
    if n and k > n:
        raise ValueError("k exceeds the number of vertices")
    keys = {
        "degree": [F.col("is_dummy"), F.col("degree").desc(), F.col("vid")],
        "id": [F.col("is_dummy"), F.col("vid")],
        "hash": [F.col("is_dummy"), F.md5(F.concat_ws(":", F.lit(seed), "vid")), F.col("vid")],
    }[order]
    cells = pad(g.vertices, k).join(g.degrees(), "vid", "left").withColumn("degree", F.coalesce("degree", F.lit(0)))
    ranked = global_rank(cells, keys)
    return ranked.select(
        F.floor(F.col("rank") / k).cast("long").alias("row"),
        (F.col("rank") % k).cast("int").alias("col"),
        "vid",
        "is_dummy",
        F.when(F.col("is_dummy"), "pad").otherwise("single").alias("origin"),
    )
