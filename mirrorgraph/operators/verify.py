"""Checks that a publication is what it claims to be; each returns rows (check, violations)."""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph
from . import attack, shapes
from .graphs import components
from .igraph import tag


def _rows(spark, counts: list[tuple[str, DataFrame]]) -> DataFrame:
    parts = [df.agg(F.count(F.lit(1)).alias("violations")).select(F.lit(name).alias("check"), "violations") for name, df in counts]
    return reduce(DataFrame.unionByName, parts)


def k_isomorphic(vm: DataFrame, published: DataFrame, k: int) -> DataFrame:
    """No edge between columns, 0 or k edges to a slot group, every vertex in one cell, every row complete."""
    tagged = tag(published.select("src", "dst"), vm)
    inside = tagged.where("col_a = col_b").groupBy(F.least("row_a", "row_b").alias("lo"), F.greatest("row_a", "row_b").alias("hi"))
    cols = vm.groupBy("row").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("col").alias("d"))
    return _rows(
        vm.sparkSession,
        [
            ("edge between copies", tagged.where("col_a <> col_b")),
            ("edge outside the mapping", published.join(vm.select(F.col("vid").alias("src")), "src", "left_anti")),
            ("incomplete slot group", inside.count().where(F.col("count") != k)),
            ("vertex in several cells", vm.groupBy("vid").count().where("count > 1")),
            ("incomplete row", cols.where((F.col("n") != k) | (F.col("d") != k))),
        ],
    )


def partition(g: Graph, vm: DataFrame) -> DataFrame:
    """Every vertex of the graph is in the mapping and the mapping's other vertices are dummies."""
    real = vm.where("not is_dummy").select("vid")
    return _rows(
        g.spark,
        [("vertex missing", g.vertices.join(real, "vid", "left_anti")), ("vertex invented", real.join(g.vertices, "vid", "left_anti"))],
    )


def rotations(vm: DataFrame, published: DataFrame, k: int) -> DataFrame:
    """(shift, broken_edges, fixed_vertices): each shift of the columns by 1..k-1 maps edges to edges and moves every
    vertex. The images of all shifts are formed in one pass."""
    shifts = F.explode(F.sequence(F.lit(1), F.lit(k - 1)))
    there = vm.select("row", F.col("col").alias("to"), F.col("vid").alias("image"))
    moved = vm.withColumn("shift", shifts).withColumn("to", (F.col("col") + F.col("shift")) % k).join(there, ["row", "to"]).select("shift", "vid", "image")
    a = moved.select("shift", F.col("vid").alias("src"), F.col("image").alias("u"))
    b = moved.select("shift", F.col("vid").alias("dst"), F.col("image").alias("w"))
    images = published.select("src", "dst").join(a, "src").join(b, ["shift", "dst"]).select("shift", F.least("u", "w").alias("src"), F.greatest("u", "w").alias("dst"))
    broken = images.join(published.select("src", "dst"), ["src", "dst"], "left_anti").groupBy("shift").count()
    fixed = moved.where("vid = image").groupBy("shift").count().withColumnRenamed("count", "fixed")
    every = vm.sparkSession.range(1, k).select(F.col("id").cast("int").alias("shift"))
    return every.join(broken, "shift", "left").join(fixed, "shift", "left").select(
        "shift", F.coalesce("count", F.lit(0)).alias("broken_edges"), F.coalesce("fixed", F.lit(0)).alias("fixed_vertices")
    )


def cut_bound(gap: int, crossing: int, sum_missing: int, k: int) -> tuple[bool, bool]:
    """Whether the gap keeps the stated bound, max(k, C), and the sharper one, max(k // 2, C)."""
    c = max(0, crossing - sum_missing)
    return abs(gap) <= max(k, c), abs(gap) <= max(k // 2, c)


def soundness(published: Graph, vm: DataFrame, probes: dict[str, attack.Probe], k: int) -> DataFrame:
    """(check, violations): probes whose candidates do not spread evenly over the copies."""
    parts = []
    for name, probe in probes.items():
        per = attack.candidates(published.edges, probe).join(vm, "vid").groupBy("col").count()
        spread = per.agg(F.min("count").alias("lo"), F.max("count").alias("hi"), F.count(F.lit(1)).alias("n"))
        parts.append((name, spread.where((F.col("n") > 0) & ((F.col("lo") != F.col("hi")) | (F.col("n") != k)))))
    return _rows(vm.sparkSession, parts)


def largest_components(published: Graph, k: int, most: int = 12, vm: DataFrame | None = None) -> DataFrame:
    """(size, n_components, n_isomorphic, bound, enough): the largest components, how many of them are isomorphic, the
    chance that an attacker who knows one whole finds its owner, and whether there are k of them.

    With the mapping, components on the same rows of different copies are isomorphic by construction, so the count is
    exact or too small and the bound errs on the safe side, at any size. Without it isomorphism is settled on components
    of up to `most` edges; where several are larger, n_isomorphic, bound and enough are null: equal degree counts would
    overstate the one and understate the other."""
    roots = components(published)
    sizes = roots.groupBy("root").count()
    largest = sizes.agg(F.max("count").alias("count"))
    top = sizes.join(F.broadcast(largest), "count").select("root", "count")  # one row
    total = top.groupBy("count").agg(F.count(F.lit(1)).alias("n_components"))
    if vm is not None:
        cells = roots.join(top, "root").join(vm, "vid")
        rows = F.struct(F.min("row"), F.max("row"), F.sum(F.xxhash64("row").cast("decimal(38,0)"))).cast("string")
        n_iso = cells.groupBy("root").agg(rows.alias("code")).groupBy("code").count().agg(F.max("count").alias("n_isomorphic"))
    else:
        edges = published.edges.join(roots.select(F.col("vid").alias("src"), "root"), "src").join(top, "root")
        n_e = edges.groupBy("root").count().agg(F.max("count")).first()[0] or 0
        settled = (F.sum("count") == 1) | F.lit(n_e <= most)
        n_iso = _signatures(published, edges, roots, top, n_e <= most).groupBy("code").count().agg(F.when(settled, F.max("count")).alias("n_isomorphic"))
    return total.join(F.broadcast(n_iso)).select(
        F.col("count").alias("size"), "n_components", "n_isomorphic", (1 / F.col("n_isomorphic")).alias("bound"), (F.col("n_isomorphic") >= k).alias("enough")
    )


def _signatures(published: Graph, edges: DataFrame, roots: DataFrame, top: DataFrame, exact: bool) -> DataFrame:
    """(root, code) of the largest components: degree counts, and the canonical form where that is asked for."""
    degrees = published.degrees().join(roots, "vid").join(top, "root")
    signature = degrees.groupBy("root", "degree").count().groupBy("root").agg(F.sort_array(F.collect_list(F.struct("degree", "count"))).cast("string").alias("code"))
    if not exact:
        return signature

    def name(batches):
        for batch in batches:
            codes = [shapes.code_of([(e["src"], e["dst"]) for e in es])[0] for es in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(codes, pa.string())], names=["root", "exact"])

    lists = edges.groupBy("root").agg(F.collect_list(F.struct("src", "dst")).alias("elist")).mapInArrow(name, "root long, exact string")
    return signature.join(lists, "root", "left").select("root", F.concat_ws("|", "code", "exact").alias("code"))


def series(releases: list[tuple[Graph, DataFrame, DataFrame]], k: int) -> DataFrame:
    """(release, check, violations) of each release: graph, mapping, published edges. What each must be by itself, and
    that its compound ids stand on k nodes each."""
    parts = []
    for r, (g, vm, published) in enumerate(releases):
        cid = F.sort_array(F.collect_list("vid")).alias("cid")  # k ids a row
        nodes = vm.join(vm.groupBy("row").agg(cid), "row").select("cid")
        checks = k_isomorphic(vm, published, k).unionByName(partition(g, vm)).unionByName(compound(nodes, k))
        parts.append(checks.select(F.lit(r).alias("release"), "check", "violations"))
    return reduce(DataFrame.unionByName, parts)


def effort(n_vertices: int, k: int, steps: int, cost: dict) -> list[tuple[str, int]]:
    """(check, violations): no more steps than vertices of a copy, and no more edges edited than the worst case."""
    rows = -(-n_vertices // k)
    return [("more steps than rows", int(steps > rows)), ("more edits than the worst case", int(cost["added"] > (k - 1) * cost["n_e"] or cost["edit_distance"] > cost["n_e"] + cost["n_e_pub"]))]


def compound(published_ids: DataFrame, k: int) -> DataFrame:
    """(check, violations): compound ids that do not stand on exactly k nodes. published_ids: one row per node, cid."""
    return _rows(published_ids.sparkSession, [("compound id on other than k nodes", published_ids.groupBy("cid").count().where(F.col("count") != k))])
