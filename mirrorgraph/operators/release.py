"""Series of releases: compound ids, churn, and their sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, Published
from ..plans.publish import publish as publish_graph
from . import igraph


def compound(vm: DataFrame) -> DataFrame:
    """(row, cid): the sorted ids of a mapping row, which replace each of them. Dummies have no id."""
    return vm.groupBy("row").agg(F.sort_array(F.collect_list(F.when(~F.col("is_dummy"), F.col("vid")))).alias("cid"))


def nodes(vm: DataFrame) -> DataFrame:
    """(col, row, cid): the nodes as published."""
    return vm.join(compound(vm), "row").select("col", "row", "cid")


def emit(template: DataFrame, vm: DataFrame) -> DataFrame:
    """(col, cid_src, cid_dst): published edges over compound ids."""
    ids = compound(vm)
    edges = igraph.materialise(template, vm)
    a, b = ids.select(F.col("row").alias("row_lo"), F.col("cid").alias("cid_src")), ids.select(F.col("row").alias("row_hi"), F.col("cid").alias("cid_dst"))
    return edges.join(a, "row_lo").join(b, "row_hi").select("col", "cid_src", "cid_dst")


def publish(g: Graph, k: int, method: str = "frequency", **options) -> Published:
    """One release; nothing of earlier ones is needed."""
    return publish_graph(g, k, method, **options)


def id_size(k: int, n_first: int, n_now: int) -> tuple[int, float]:
    """Ids in a compound id, and the bound of generalised ids."""
    return k, 2 * k - 1 + n_first / n_now


def churn(vertices: DataFrame, n_releases: int = 10, rate: float = 0.1, seed: int = 0) -> DataFrame:
    """(release, vid): in each later release this share of the first vertices leaves, by hash order, and as many new
    ones (negative ids) join and stay."""
    n = vertices.count()
    each = int(n * rate)
    ranked = vertices.select("vid", F.md5(F.concat_ws(":", F.lit(seed), "vid")).alias("h"))
    from .ranks import global_rank

    ranked = global_rank(ranked, [F.col("h"), F.col("vid")], "r")
    leaves = F.when(F.lit(each) > 0, F.floor(F.col("r") / each) + 2).otherwise(F.lit(n_releases + 1))
    old = ranked.select("vid", F.explode(F.sequence(F.lit(1), F.least(leaves - 1, F.lit(n_releases)).cast("int"))).alias("release"))
    spark = vertices.sparkSession
    new = spark.range(each * (n_releases - 1)).select(
        (-F.col("id") - 1).alias("vid"), F.explode(F.sequence((F.floor(F.col("id") / max(each, 1)) + 2).cast("int"), F.lit(n_releases))).alias("release")
    )
    return old.select("release", "vid").unionByName(new.select("release", "vid"))


__all__ = ["churn", "compound", "emit", "id_size", "nodes", "publish"]
