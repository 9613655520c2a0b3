"""What the method is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph


def random_graph(g: Graph, m: int, seed: int = 0) -> Graph:
    """As many vertices and m edges at random: hashed counters name pairs of ranks, loops and repeats go, and of what
    is left the m of least counter stay. Draws grow until there are enough."""
    from .ranks import global_rank

    n = g.vertices.count()
    if m > n * (n - 1) // 2:
        raise ValueError("more edges than pairs")
    ranked = global_rank(g.vertices.select("vid"), [F.col("vid")], "r")
    draws = m + m // 2 + 64
    while True:
        pairs = drawn(g.spark, n, draws, seed)
        if pairs.count() >= m:
            break
        draws *= 2
    few = pairs.orderBy("i").limit(m)
    a, b = ranked.select(F.col("r").alias("x"), F.col("vid").alias("u")), ranked.select(F.col("r").alias("y"), F.col("vid").alias("w"))
    edges = few.join(a, "x").join(b, "y").select(F.least("u", "w").alias("src"), F.greatest("u", "w").alias("dst"))
    return Graph(g.vertices, edges)


def drawn(spark, n: int, draws: int, seed: int) -> DataFrame:
    """(x, y, i): distinct pairs of ranks x < y with the first counter that named them."""
    number = lambda tag: F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), F.lit(tag), "id")), 1, 12), 16, 10).cast("long") % n
    both = spark.range(draws).select("id", number("a").alias("p"), number("b").alias("q")).where("p <> q")
    return both.groupBy(F.least("p", "q").alias("x"), F.greatest("p", "q").alias("y")).agg(F.min("id").alias("i"))


def retain_deleted(ids: DataFrame) -> DataFrame:
    """(release, active, phantom, share): releases that keep every id once seen. ids: (release, vid)."""
    last = ids.agg(F.max("release")).first()[0] or 0
    first = ids.groupBy("vid").agg(F.min("release").alias("first"))
    kept = first.select("vid", F.explode(F.sequence("first", F.lit(last).cast("int"))).alias("release"))
    alive = ids.select("release", "vid", F.lit(1).alias("__alive")).distinct()
    joined = kept.join(alive, ["release", "vid"], "left")
    active, phantom = F.count("__alive"), F.count_if(F.col("__alive").isNull())
    return joined.groupBy("release").agg(active.alias("active"), phantom.alias("phantom"), (phantom / (active + phantom)).alias("share"))


def worst_case(n_edges: int, k: int) -> dict[str, float]:
    """Edges edited at worst: ours, and the scheme of automorphic copies, which only adds."""
    return {"isomorphic": k * n_edges / 2, "automorphic": (k - 1) * n_edges}
