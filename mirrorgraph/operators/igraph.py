"""Edges of the copies: slot groups, the balanced cut, the template, and the published edges.

A pair of mapping rows has k candidate edges, one in each copy. With x groups kept the published graph has k * x
edges, so the best balance between what is added and what is lost is at the whole number nearest to edges / k, as far
as there are groups; groups with fewest missing edges are kept first. Only a histogram of k numbers reaches the driver.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, stage
from .ranks import global_rank


def tag(edges: DataFrame, vm: DataFrame) -> DataFrame:
    """Edges with the column and row of both ends."""
    a = vm.select(F.col("vid").alias("src"), F.col("col").alias("col_a"), F.col("row").alias("row_a"))
    b = vm.select(F.col("vid").alias("dst"), F.col("col").alias("col_b"), F.col("row").alias("row_b"))
    return edges.join(a, "src").join(b, "dst")


def slot_groups(edges: DataFrame, vm: DataFrame, k: int) -> tuple[DataFrame, int]:
    """(row_lo, row_hi, present, missing), and how many edges cross copies."""
    tagged = tag(edges, vm)
    folded = stage(
        tagged.groupBy(
            (F.col("col_a") != F.col("col_b")).alias("crossing"),
            F.when(F.col("col_a") == F.col("col_b"), F.least("row_a", "row_b")).alias("row_lo"),
            F.when(F.col("col_a") == F.col("col_b"), F.greatest("row_a", "row_b")).alias("row_hi"),
        ).agg(F.count(F.lit(1)).cast("int").alias("present")),
        "slots",
    )
    crossing = folded.where("crossing").agg(F.sum("present")).first()[0] or 0
    groups = folded.where("not crossing").select("row_lo", "row_hi", "present", (F.lit(k) - F.col("present")).alias("missing"))
    return groups, int(crossing)


@dataclass(frozen=True)
class Cut:
    """Groups with fewer than `bucket` missing edges stay, and `quota` of those with exactly that many."""

    x: int
    bucket: int
    quota: int
    gap: int
    added: int
    dropped_inside: int
    crossing: int
    n_groups: int
    sum_missing: int
    n_edges: int
    k: int

    @property
    def edit_distance(self) -> int:
        return self.added + self.dropped_inside + self.crossing


def cut(groups: DataFrame, crossing: int, k: int, objective: str = "balanced") -> Cut:
    """balanced: least gap in edge counts, then least edit distance. edit_only: keep a group if fewer edges are added
    than would be lost. add_all, delete_all: keep every group, none."""
    histogram = {r["missing"]: r["n"] for r in groups.groupBy("missing").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most k rows
    return cut_of(histogram, crossing, k, objective)


def cut_of(histogram: dict[int, int], crossing: int, k: int, objective: str = "balanced") -> Cut:
    g = sum(histogram.values())
    sum_missing = sum(m * n for m, n in histogram.items())
    m = k * g - sum_missing + crossing

    def missing_at(place: int) -> int:
        for bucket in sorted(histogram):
            if place <= histogram[bucket]:
                return bucket
            place -= histogram[bucket]
        return k

    if objective == "balanced":
        x, rest = divmod(m, k)
        if 2 * rest > k or (2 * rest == k and x < g and 2 * missing_at(x + 1) < k):
            x += 1
        x = min(x, g)
    elif objective == "edit_only":
        x = sum(n for b, n in histogram.items() if 2 * b < k)
    elif objective == "add_all":
        x = g
    elif objective == "delete_all":
        x = 0
    else:
        raise ValueError(f"unknown objective {objective}")
    left, added, lost, bucket, quota = x, 0, 0, 0, 0
    for b in sorted(histogram):
        take = min(left, histogram[b])
        left -= take
        added += b * take
        lost += (k - b) * (histogram[b] - take)
        if take:
            bucket, quota = b, take
    return Cut(x, bucket, quota, k * x - m, added, lost, crossing, g, sum_missing, m, k)


def keep(groups: DataFrame, c: Cut) -> DataFrame:
    """The template: (row_lo, row_hi, missing) of the kept groups. Only the boundary bucket is ranked."""
    whole = groups.where(F.col("missing") < c.bucket).select("row_lo", "row_hi", "missing")
    edge = groups.where(F.col("missing") == c.bucket).select("row_lo", "row_hi", "missing")
    ranked = global_rank(edge, [F.col("row_lo"), F.col("row_hi")], "__rank")
    return whole.unionByName(ranked.where(F.col("__rank") < c.quota).drop("__rank"))


def materialise(template: DataFrame, vm: DataFrame, edges: DataFrame | None = None) -> DataFrame:
    """(col, row_lo, row_hi, src, dst[, is_added]): the k edges of every kept group."""
    a = vm.select(F.col("row").alias("row_lo"), "col", F.col("vid").alias("u"))
    b = vm.select(F.col("row").alias("row_hi"), "col", F.col("vid").alias("w"))
    out = template.select("row_lo", "row_hi").join(a, "row_lo").join(b, ["row_hi", "col"]).select(
        "col", "row_lo", "row_hi", F.least("u", "w").alias("src"), F.greatest("u", "w").alias("dst")
    )
    if edges is None:
        return out
    marked = edges.select("src", "dst", F.lit(False).alias("__was"))
    return out.join(marked, ["src", "dst"], "left").withColumn("is_added", F.coalesce("__was", F.lit(True))).drop("__was")


def complete_edges(g: Graph, vm: DataFrame, k: int, objective: str = "balanced") -> tuple[DataFrame, Cut]:
    """The template of the published graph and its account."""
    groups, crossing = slot_groups(g.edges, vm, k)
    groups = stage(groups, "groups")
    c = cut(groups, crossing, k, objective)
    return stage(keep(groups, c), "template"), c
