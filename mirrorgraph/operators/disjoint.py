"""Vertex-disjoint selection of occurrences: rounds of local winners, greedy by conflict degree, exact by component."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Graph, stage
from .graphs import components


def conflicts(occ: DataFrame) -> DataFrame:
    """(a, b): pairs of occurrences that share a vertex. For exact selection and tests; rounds never build it."""
    at = occ.select("occ_id", F.explode("vids").alias("vid"))
    other = at.select(F.col("occ_id").alias("b"), "vid")
    return at.select(F.col("occ_id").alias("a"), "vid").join(other, "vid").where("a < b").select("a", "b").distinct()


#: Up to so many occurrences, which are a few dozen bytes each, are gone through in order in one task a value of `by`.
LOCAL_ROWS = 500_000
#: Or of each component.
ROOT_ROWS = 5_000_000


def _in_order(n_by: int):
    """Rows come sorted: of each value of `by`, every occurrence that meets none taken before."""

    def take(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        busy: set[int] = set()
        now = None
        for batch in batches:
            keep = np.zeros(batch.num_rows, bool)
            groups = list(zip(*(batch.column(1 + i).to_pylist() for i in range(n_by)), strict=True)) if n_by else [()] * batch.num_rows
            for r, (group, vids) in enumerate(zip(groups, batch.column(1 + n_by).to_pylist(), strict=True)):
                if group != now:
                    busy, now = set(), group
                if busy.isdisjoint(vids):
                    busy.update(vids)
                    keep[r] = True
            yield batch.filter(pa.array(keep)).select(list(range(1 + n_by)))

    return take


def rounds(occ: DataFrame, priority: list[Column], most: int | None = None, by: tuple[str, ...] = (), roots: DataFrame | None = None) -> DataFrame:
    """A maximal disjoint set. In each round an occurrence wins if it is first, by (priority, hash, id), at all of its
    vertices; winners' vertices go. The first of all always wins, so every round shrinks what is left. What wins is what
    one pass in order would take, and few occurrences are taken that way.

    by: columns (the class, say) within which occurrences are disjoint; one set for each of their values, all at once.
    roots: (vid, root), the component of each vertex; then many occurrences are gone through in order by component."""
    key = F.struct(*priority, F.md5(F.col("occ_id")), F.col("occ_id"))
    live = stage(occ.select("occ_id", *by, "vids", "n_v", key.alias("__key")), "live")
    few = most is None and live.count() <= LOCAL_ROWS
    if most is None and not few and roots is not None:
        of = roots.select(F.col("vid").alias("__vid"), F.col("root").alias("__root"))
        tagged = stage(live.join(of, F.col("vids")[0] == F.col("__vid")).drop("__vid"), "live")
        if tagged.groupBy(*by, "__root").count().agg(F.max("count")).first()[0] <= ROOT_ROWS:
            live, groups, few = tagged, (*by, "__root"), True
    else:
        groups = by
    if few:
        dealt = live.repartition(*groups) if groups else live.repartition(1)
        ordered = dealt.sortWithinPartitions(*groups, "__key").select("occ_id", *groups, "vids")
        won = stage(ordered.mapInArrow(_in_order(len(groups)), live.select("occ_id", *groups).schema).select("occ_id", *by), "won")
        return occ.join(won, ["occ_id", *by], "left_semi")
    won = live.select("occ_id", *by).limit(0)
    done = 0
    while True:
        at = live.select("occ_id", *by, "n_v", "__key", F.explode("vids").alias("vid"))
        first = at.groupBy(*by, "vid").agg(F.min_by(F.struct("occ_id", "n_v"), "__key").alias("o"))
        winners = first.groupBy(*by, "o.occ_id", "o.n_v").count().where("count = n_v").select("occ_id", *by)
        winners = stage(winners, "winners")
        if winners.isEmpty():
            break
        won = won.unionByName(winners)
        done += 1
        if most and done >= most:
            break
        gone = live.join(winners, ["occ_id", *by], "left_semi").select(*by, F.explode("vids").alias("vid"))
        hit = live.select("occ_id", *by, F.explode("vids").alias("vid")).join(gone, [*by, "vid"], "left_semi").select("occ_id", *by).distinct()
        live = stage(live.join(hit, ["occ_id", *by], "left_anti"), "live")
    return occ.join(won, ["occ_id", *by], "left_semi")


def greedy(occ: DataFrame, degree: str = "proxy", by: tuple[str, ...] = (), roots: DataFrame | None = None) -> DataFrame:
    """Least conflict degree first. exact: degrees of the conflict graph, with at least f / (d + 1) chosen; proxy: the
    sum over vertices of the other occurrences there, which needs no conflict graph and bounds the degree from above.
    by, roots: as in rounds, for the proxy."""
    if degree == "exact":
        pairs = conflicts(occ)
        both = pairs.select(F.col("a").alias("occ_id")).unionByName(pairs.select(F.col("b").alias("occ_id")))
        weight = both.groupBy("occ_id").count().withColumnRenamed("count", "__w")
        weighted = occ.join(weight, "occ_id", "left")
    else:
        at = occ.select("occ_id", *by, F.explode("vids").alias("vid"))
        crowd = at.groupBy(*by, "vid").count()
        weight = at.join(crowd, [*by, "vid"]).groupBy("occ_id", *by).agg(F.sum(F.col("count") - 1).alias("__w"))
        weighted = occ.join(weight, ["occ_id", *by], "left")
    weighted = weighted.withColumn("__w", F.coalesce("__w", F.lit(0)).cast("long"))
    return rounds(weighted, [F.col("__w")], by=by, roots=roots).drop("__w")


def exact(occ: DataFrame, limit: int = 30) -> DataFrame:
    """A maximum disjoint set: branch and bound in each component of the conflict graph of up to `limit` occurrences;
    larger components are selected greedily."""
    ids = stage(occ.select("occ_id").distinct().withColumn("vid", F.monotonically_increasing_id()), "ids")
    pairs = conflicts(occ)
    a, b = ids.select(F.col("occ_id").alias("a"), F.col("vid").alias("src")), ids.select(F.col("occ_id").alias("b"), F.col("vid").alias("dst"))
    edges = pairs.join(a, "a").join(b, "b").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    roots = components(Graph(ids.select("vid"), stage(edges, "conflicts"))).join(ids, "vid").select("occ_id", "root")
    tagged = occ.join(roots, "occ_id")
    sizes = tagged.groupBy("root").count()
    small = tagged.join(sizes.where(F.col("count") <= limit).select("root"), "root", "left_semi")
    large = tagged.join(sizes.where(F.col("count") > limit).select("root"), "root", "left_semi").drop("root")

    def best(rows):
        sets = [frozenset(v) for v in rows["vids"]]
        ids_ = list(rows["occ_id"])
        found: list[list[int]] = [[]]

        def search(left: list[int], chosen: list[int]) -> None:
            if len(chosen) > len(found[0]):
                found[0] = chosen
            if not left or len(chosen) + len(left) <= len(found[0]):
                return
            near = {i: [j for j in left if sets[i] & sets[j]] for i in left}
            i = min(left, key=lambda x: (len(near[x]), ids_[x]))
            for j in near[i]:  # some occurrence that meets i, or i itself, is in a maximum set
                search([x for x in left if not sets[x] & sets[j]], [*chosen, j])

        search(list(range(len(sets))), [])
        return rows.iloc[sorted(found[0])][["occ_id"]]

    chosen = small.groupBy("root").applyInPandas(best, "occ_id string")
    out = occ.join(chosen, "occ_id", "left_semi")
    return out.unionByName(greedy(large)) if not large.isEmpty() else out
