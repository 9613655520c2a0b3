"""Graph operators that the methods build on."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, stage
from ..sources.build import induced


#: Up to so many edges (16 bytes each) are gone through in one task.
LOCAL_ROWS = 4_000_000


def _united(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(vid, root) of every vertex with an edge; edges come in one partition."""
    found = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
    if not found:
        return
    src, dst = (np.concatenate(x) for x in zip(*found, strict=True))
    ids = np.unique(np.concatenate([src, dst]))
    a, b = np.searchsorted(ids, src), np.searchsorted(ids, dst)
    root = np.arange(len(ids))
    while len(a):
        a, b = root[a], root[b]
        apart = a != b
        a, b = np.minimum(a, b)[apart], np.maximum(a, b)[apart]
        np.minimum.at(root, b, a)
        while (root != root[root]).any():
            root = root[root]
    yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(ids[root], pa.int64())], names=["vid", "root"])


def components(g: Graph) -> DataFrame:
    """(vid, root): each vertex with the least vertex of its component; alternating large and small stars, or one pass
    over few edges."""
    if g.edges.limit(LOCAL_ROWS + 1).count() <= LOCAL_ROWS:
        met = stage(g.edges.select("src", "dst").repartition(1).mapInArrow(_united, "vid long, root long"), "roots")
        return g.vertices.join(met, "vid", "left").select("vid", F.coalesce("root", "vid").alias("root"))
    now, before = stage(g.edges.select(F.col("dst").alias("u"), F.col("src").alias("v")), "stars"), None
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = stage(both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), "stars")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = stage(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), "stars")
        mark = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == before:
            return g.vertices.join(now.select(F.col("u").alias("vid"), F.col("v").alias("root")), "vid", "left").select(
                "vid", F.coalesce("root", "vid").alias("root")
            )
        before = mark


def kcore(g: Graph, k: int) -> Graph:
    """The largest subgraph whose vertices all have degree k or more; peels until none goes."""
    now = Graph(g.vertices, stage(g.edges, "core"))
    while True:
        kept = stage(now.degrees().where(F.col("degree") >= k).select("vid"), "core")
        after = induced(now, kept)
        after = Graph(kept, stage(after.edges, "core"))
        if after.edges.count() == now.edges.count():
            return after
        now = after


def neighbourhood(g: Graph, v: int, d: int = 1) -> Graph:
    """The subgraph induced by all vertices within d hops of v."""
    seen = g.vertices.where(F.col("vid") == v)
    adjacency = g.adjacency()
    for _ in range(d):
        step = adjacency.join(seen, "vid").select(F.col("nbr").alias("vid"))
        seen = seen.unionByName(step).distinct()
    return induced(g, seen)


def triangles(g: Graph) -> DataFrame:
    """(a, b, c): each triangle once; edges point from lower to higher (degree, vid), so hubs make few wedges."""
    degree = g.degrees()
    d1 = degree.select(F.col("vid").alias("src"), F.col("degree").alias("ds"))
    d2 = degree.select(F.col("vid").alias("dst"), F.col("degree").alias("dd"))
    up = F.struct("ds", "src") < F.struct("dd", "dst")
    e = g.edges.join(d1, "src").join(d2, "dst").select(
        F.when(up, F.col("src")).otherwise(F.col("dst")).alias("lo"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("hi")
    )
    x = e.select(F.col("lo").alias("a"), F.col("hi").alias("b"))
    y = e.select(F.col("lo").alias("a"), F.col("hi").alias("c"))
    wedges = x.join(y, "a").where("b < c")
    closing = g.edges.select(F.col("src").alias("b"), F.col("dst").alias("c"))
    return wedges.join(closing, ["b", "c"]).select("a", "b", "c")
