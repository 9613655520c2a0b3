"""Anonymisation cost: gap in edge counts first, edit distance second."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .igraph import Cut


def edit_distance(edges: DataFrame, published: DataFrame) -> DataFrame:
    """(edit_distance, added, lost): edges in one set only, from one full outer join."""
    a = edges.select("src", "dst", F.lit(1).alias("__a"))
    b = published.select("src", "dst", F.lit(1).alias("__b"))
    joined = a.join(b, ["src", "dst"], "full_outer")
    added, lost = F.count_if(F.col("__a").isNull()), F.count_if(F.col("__b").isNull())
    return joined.agg((added + lost).alias("edit_distance"), added.alias("added"), lost.alias("lost"))


def anonymisation_cost(edges: DataFrame, published: DataFrame) -> DataFrame:
    """(edge_gap, edit_distance); gap without sign."""
    a = edges.select("src", "dst", F.lit(1).alias("__a"))
    b = published.select("src", "dst", F.lit(1).alias("__b"))
    joined = a.join(b, ["src", "dst"], "full_outer")
    n, m = F.count("__a"), F.count("__b")
    return joined.agg(F.abs(m - n).alias("edge_gap"), F.count_if(F.col("__a").isNull() | F.col("__b").isNull()).alias("edit_distance"))


def better(costs: DataFrame) -> DataFrame:
    """The least row of (edge_gap, edit_distance, method)."""
    least = F.min(F.struct("edge_gap", "edit_distance", "method")).alias("c")
    return costs.agg(least).select("c.*")


def row(c: Cut, n_vertices: int) -> tuple:
    return (n_vertices, c.n_edges, c.k * c.x, c.added, c.dropped_inside, c.crossing, c.gap, c.edit_distance, c.k, c.x, c.n_groups, c.sum_missing)


SCHEMA = (
    "n_v long, n_e long, n_e_pub long, added long, dropped_inside long, crossing long, edge_gap long, edit_distance long, k int, "
    "kept_groups long, slot_groups long, sum_missing long"
)
