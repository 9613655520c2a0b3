"""Utility: distributions of degree, path length and clustering, distances between them, size and retained edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import Graph, stage
from .attack import pair_distances
from .graphs import triangles


def _shares(counted: DataFrame) -> DataFrame:
    """value, n, frac of a histogram (value, n): a few rows."""
    return counted.withColumn("frac", F.col("n") / F.sum("n").over(Window.partitionBy(F.lit(0))))


def degree_distribution(g: Graph) -> DataFrame:
    return _shares(g.degrees().groupBy(F.col("degree").cast("double").alias("value")).agg(F.count(F.lit(1)).alias("n")))


def clustering_by_vertex(g: Graph, low_degree: str = "zero") -> DataFrame:
    """(vid, coefficient): linked pairs of neighbours over all pairs; vertices of degree under 2 are 0, or dropped."""
    t = triangles(g)
    corners = t.select(F.explode(F.array("a", "b", "c")).alias("vid")).groupBy("vid").count()
    joined = g.degrees().join(corners, "vid", "left")
    value = F.when(F.col("degree") < 2, F.lit(0.0)).otherwise(2.0 * F.coalesce("count", F.lit(0)) / (F.col("degree") * (F.col("degree") - 1)))
    out = joined.select("vid", "degree", value.alias("coefficient"))
    return (out.where("degree > 1") if low_degree == "drop" else out).select("vid", "coefficient")


def clustering(g: Graph, low_degree: str = "zero") -> DataFrame:
    by = clustering_by_vertex(g, low_degree)
    return _shares(by.groupBy(F.round("coefficient", 2).alias("value")).agg(F.count(F.lit(1)).alias("n")))


def sampled_pairs(g: Graph, n_pairs: int = 500, seed: int = 0) -> DataFrame:
    """(a, b): vertices in order of a hash, taken two by two; n_pairs pairs, which is the size of the feature."""
    order = [F.md5(F.concat_ws(":", F.lit(seed), "vid")), F.col("vid")]
    few = g.vertices.orderBy(*order).limit(2 * n_pairs)
    ranked = few.withColumn("r", F.row_number().over(Window.orderBy(*order)) - 1)  # at most 2 * n_pairs rows
    a = ranked.where("r % 2 = 0").select(F.floor(F.col("r") / 2).alias("p"), F.col("vid").alias("a"))
    return a.join(ranked.where("r % 2 = 1").select(F.floor(F.col("r") / 2).alias("p"), F.col("vid").alias("b")), "p").select("a", "b")


def path_lengths(g: Graph, n_pairs: int = 500, scope: str = "all", vm: DataFrame | None = None, seed: int = 0, max_depth: int | None = None) -> DataFrame:
    """(value, n, frac): shortest lengths between sampled pairs; -1: no path. scope: all; reachable; same_copy, whose
    pairs are those within one column of vm."""
    pairs = stage(sampled_pairs(g, n_pairs, seed), "pairs")
    if scope == "same_copy":
        a, b = vm.select(F.col("vid").alias("a"), F.col("col").alias("ca")), vm.select(F.col("vid").alias("b"), F.col("col").alias("cb"))
        pairs = stage(pairs.join(a, "a").join(b, "b").where("ca = cb").select("a", "b"), "pairs")
    near = pair_distances(g, pairs, max_depth)
    found = pairs.join(near, ["a", "b"], "left")
    if scope == "reachable":
        found = found.where("dist is not null")
    return _shares(found.groupBy(F.coalesce("dist", F.lit(-1)).cast("double").alias("value")).agg(F.count(F.lit(1)).alias("n")))


def size_report(g: Graph) -> DataFrame:
    n, m = g.vertices.agg(F.count(F.lit(1)).alias("n_v")), g.edges.agg(F.count(F.lit(1)).alias("n_e"))
    one = F.lit(1).alias("__one")
    return n.select("n_v", one).join(F.broadcast(m.select("n_e", one)), "__one").select("n_v", "n_e", F.when(F.col("n_v") > 0, 2 * F.col("n_e") / F.col("n_v")).alias("avg_degree"))


def compare(a: DataFrame, b: DataFrame) -> DataFrame:
    """(l1_half, ks, wasserstein) of two histograms (value, frac). They have as many rows as there are values."""
    x, y = a.select("value", F.col("frac").alias("fa")), b.select("value", F.col("frac").alias("fb"))
    both = x.join(y, "value", "full_outer").select("value", F.coalesce("fa", F.lit(0.0)).alias("fa"), F.coalesce("fb", F.lit(0.0)).alias("fb"))
    by = Window.partitionBy(F.lit(0)).orderBy("value")
    upto = by.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    c = both.withColumn("d", F.sum("fa").over(upto) - F.sum("fb").over(upto)).withColumn("step", F.lead("value").over(by) - F.col("value"))
    return c.agg(
        (F.sum(F.abs(F.col("fa") - F.col("fb"))) / 2).alias("l1_half"),
        F.max(F.abs("d")).alias("ks"),
        F.sum(F.abs("d") * F.coalesce("step", F.lit(0.0))).alias("wasserstein"),
    )


def retained(edges: DataFrame, published: DataFrame) -> DataFrame:
    """(retained, invented): share of the original edges kept, share of the published edges that are new."""
    a = edges.select("src", "dst", F.lit(1).alias("__a"))
    b = published.select("src", "dst", F.lit(1).alias("__b"))
    joined = a.join(b, ["src", "dst"], "full_outer")
    both, n, m = F.count_if(F.col("__a").isNotNull() & F.col("__b").isNotNull()), F.count("__a"), F.count("__b")
    return joined.agg((both / n).alias("retained"), (1 - both / m).alias("invented"))


def symmetry(vm: DataFrame) -> DataFrame:
    """(origin, n, share): how many vertices were placed by whole patterns, completion, and one by one."""
    real = vm.where("not is_dummy").groupBy("origin").agg(F.count(F.lit(1)).alias("n"))
    return real.withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy(F.lit(0))))
