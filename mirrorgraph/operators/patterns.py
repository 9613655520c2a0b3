"""Enumeration of small connected subgraphs, their classes and statistics.

Occurrences grow by one edge a step through a join with the adjacency; equal edge sets meet in one shuffle and stay
once. Naming is a Python step over Arrow batches of tiny edge lists, cached by shape.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import Graph, graph, stage
from .graphs import components
from .shapes import code_of, template

NAMED = "occ_id string, code string, n_v int, n_e int, vids array<long>, max_deg long, n_max_deg int, elist array<struct<src:long,dst:long>>"


def default_max_edges(g: Graph) -> int:
    """The average degree, rounded, 1 at least."""
    n = g.vertices.count()
    return max(1, int(2 * g.edges.count() / n + 0.5)) if n else 1


def _vids(elist: str) -> Column:
    return F.array_sort(F.array_distinct(F.flatten(F.transform(elist, lambda e: F.array(e["src"], e["dst"])))))


def by_hash(elist: str = "elist") -> list[Column]:
    """The order of edge sets under a cap: a hash of the hashes of their edges, which edges added one by one keep up to date."""
    both = F.aggregate(elist, F.lit(0).cast("long"), lambda x, e: x.bitwiseXOR(F.xxhash64(e["src"], e["dst"])))
    return [F.xxhash64(both), F.col(elist)]


def edge_sets(edges: DataFrame, z: int, cap_per_root: int | None = None) -> DataFrame:
    """elist: all connected edge sets of size z, sorted, each once. cap_per_root keeps, in every step, that many per
    least vertex, by hash: a bound for graphs whose hubs make enumeration exponential; off by default."""
    e = F.struct("src", "dst")
    now = edges.select(F.array(e).alias("elist"))
    both = edges.select(F.col("src").alias("vid"), e.alias("e")).unionByName(edges.select(F.col("dst").alias("vid"), e.alias("e")))
    for _ in range(z - 1):
        grown = now.select("elist", F.explode(_vids("elist")).alias("vid")).join(both, "vid").where(~F.array_contains("elist", F.col("e")))
        now = grown.select(F.array_sort(F.concat("elist", F.array("e"))).alias("elist")).distinct()
        if cap_per_root:
            root = F.col("elist")[0]["src"]
            by = Window.partitionBy(root).orderBy(*by_hash())
            now = now.withColumn("__n", F.row_number().over(by)).where(F.col("__n") <= cap_per_root).drop("__n")
    return now


def degree_code(elist: str = "elist") -> Column:
    """Sorted degree sequence: a complete name of classes of up to four edges, in built-in functions."""
    ends = F.flatten(F.transform(elist, lambda e: F.array(e["src"], e["dst"])))
    counts = F.transform(_vids(elist), lambda v: F.size(F.filter(ends, lambda w: w == v)))
    return F.array_join(F.transform(F.array_sort(counts), lambda c: c.cast("string")), "")


def _name(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    import hashlib

    for batch in batches:
        out: list[list] = [[] for _ in range(8)]
        for elist, degrees in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            degree = {d["vid"]: d["degree"] for d in degrees}
            edges = [(e["src"], e["dst"]) for e in elist]
            code, vids = code_of(edges, lambda v: (-degree[v], v))
            most = max(degree.values())
            key = hashlib.md5(repr(edges).encode()).hexdigest()
            for column, v in zip(out, (key, code, len(vids), len(edges), vids, most, sum(d == most for d in degree.values()), elist), strict=True):
                column.append(v)
        kinds = [pa.string(), pa.string(), pa.int32(), pa.int32(), pa.list_(pa.int64()), pa.int64(), pa.int32(), batch.schema.field(0).type]
        names = ["occ_id", "code", "n_v", "n_e", "vids", "max_deg", "n_max_deg", "elist"]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=names)


def named(sets: DataFrame, degrees: DataFrame) -> DataFrame:
    """Occurrences (schema NAMED) of edge sets; vids stand in the class's canonical order, so position p of one
    occurrence is aligned with position p of any other, and of automorphic choices higher degrees come first."""
    rows = sets.withColumn("__key", F.md5(F.to_json("elist")))
    ends = rows.select("__key", F.explode(_vids("elist")).alias("vid")).join(degrees, "vid")
    per = ends.groupBy("__key").agg(F.collect_list(F.struct("vid", "degree")).alias("degrees"))
    joined = rows.join(per, "__key").select("elist", "degrees")
    return joined.mapInArrow(_name, NAMED)


def cover(g: Graph, z: int) -> DataFrame:
    """elist: components that have 1 to z - 1 edges, whole."""
    roots = components(g)
    tagged = g.edges.join(roots.select(F.col("vid").alias("src"), "root"), "src")
    sizes = tagged.groupBy("root").count().where(F.col("count") < z).select("root")
    small = tagged.join(sizes, "root", "left_semi")
    return small.groupBy("root").agg(F.array_sort(F.collect_list(F.struct("src", "dst"))).alias("elist")).select("elist")


def small_classes(g: Graph, z: int, degrees: DataFrame) -> list[tuple[str, int]]:
    """(code, edges) of the components that have 1 to z - 1 edges."""
    small = named(cover(g, z), degrees)
    return [(r["code"], r["n_e"]) for r in small.select("code", "n_e").distinct().collect()]  # no more than shapes


def occurrences(
    g: Graph, z: int, cap_per_root: int | None = None, covered: bool = True, degrees: DataFrame | None = None, classes: list[tuple[str, int]] | None = None
) -> DataFrame:
    """All occurrences of patterns of z edges, and of the classes of the small components that these leave out; or of
    the classes given (code, edges). degrees: of a graph that g is what is left of."""
    degrees = g.degrees() if degrees is None else degrees
    found = named(edge_sets(g.edges, z, cap_per_root), degrees)
    if not covered or z == 1:
        return found
    if classes is None:
        classes = small_classes(g, z, degrees)
    for size in sorted({n for _, n in classes}):  # fewer than z numbers
        own = [code for code, n in classes if n == size]
        sets = edge_sets(g.edges, size, cap_per_root)
        alike = sets.where(degree_code().isin([degrees_of(code) for code in own]))
        found = found.unionByName(named(alike, degrees).where(F.col("code").isin(own)))
    return found


def degrees_of(code: str) -> str:
    """What degree_code() gives for edge sets of this class."""
    n, edges = template(code)
    return "".join(str(d) for d in sorted(sum(v in e for e in edges) for v in range(n)))


def statistics(occ: DataFrame, disjoint: DataFrame | None = None) -> DataFrame:
    """code, n_v, n_e, freq, n_disjoint, max_deg, max_deg_count: degrees over the disjoint occurrences, if given."""
    base = occ.groupBy("code", "n_v", "n_e").agg(F.count(F.lit(1)).alias("freq"))
    over = disjoint if disjoint is not None else occ
    most = over.groupBy("code").agg(F.max("max_deg").alias("max_deg"), F.count(F.lit(1)).alias("n_disjoint"))
    counted = over.join(most.select("code", F.col("max_deg").alias("__m")), "code").where(F.col("max_deg") == F.col("__m"))
    counted = counted.groupBy("code").agg(F.count(F.lit(1)).alias("max_deg_count"))
    return base.join(most, "code", "left").join(counted, "code", "left")


#: Up to so many vertices are sent to all executors.
SENT_ROWS = 1_000_000


def prune(occ: DataFrame, gone: DataFrame) -> DataFrame:
    """The occurrences that touch none of the vertices gone (vid). Few of these are looked up place by place, which moves no
    occurrence."""
    if gone.count() <= SENT_ROWS:
        for place in range(occ.agg(F.max("n_v")).first()[0] or 0):
            occ = occ.join(F.broadcast(gone.select(F.col("vid").alias("__gone"))), F.get("vids", F.lit(place)) == F.col("__gone"), "left_anti")
        return occ
    hit = occ.select("occ_id", F.explode("vids").alias("vid")).join(gone, "vid", "left_semi").select("occ_id").distinct()
    return occ.join(hit, "occ_id", "left_anti")


def residual(g: Graph, gone: DataFrame) -> Graph:
    """The graph without the vertices gone (vid)."""
    edges = g.edges.join(gone.select(F.col("vid").alias("src")), "src", "left_anti").join(gone.select(F.col("vid").alias("dst")), "dst", "left_anti")
    return Graph(stage(g.vertices.join(gone, "vid", "left_anti"), "live"), stage(edges.select("src", "dst"), "live"))


__all__ = ["graph", "occurrences", "statistics", "edge_sets", "degree_code", "prune", "residual", "cover", "default_max_edges", "named", "small_classes"]
