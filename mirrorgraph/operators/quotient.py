"""A published graph is k equal copies, so its measures are those of the template: one k-th of the rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph


def template_graph(template: DataFrame, vm: DataFrame) -> Graph:
    """The template as a graph on mapping rows."""
    rows = vm.select(F.col("row").alias("vid")).distinct()
    return Graph(rows, template.select(F.col("row_lo").alias("src"), F.col("row_hi").alias("dst")))


def scale(distribution: DataFrame, k: int) -> DataFrame:
    """A distribution (value, n, frac) of the template as that of the published graph."""
    return distribution.withColumn("n", F.col("n") * k)


def candidates(template_candidates: DataFrame, vm: DataFrame) -> DataFrame:
    """Candidates found in the template as vertices of all copies."""
    return template_candidates.select(F.col("vid").alias("row")).join(vm, "row").select("vid")
