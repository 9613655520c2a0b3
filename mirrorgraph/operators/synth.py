"""Graph synthesis: how vertices come into k aligned copies."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import VM, Graph, pad, stage
from . import patterns, shapes, within
from .complete import complete
from .disjoint import greedy, rounds
from .graphs import components
from .mapping import single_vertex
from .ranks import global_rank

#: Given the live graph and k, k disjoint occurrences of one pattern (or a multiple of k): code, n_v, vids, col, batch; or none.
Chooser = Callable[[Graph, int], DataFrame | None]


def by_priority() -> list[Column]:
    """Larger patterns first, then those with vertices of higher degree, then those with more of them."""
    return [-F.col("n_e"), -F.col("max_deg"), -F.col("n_max_deg"), F.col("code")]


def assign(chosen: DataFrame, k: int, policy: str = "rank") -> DataFrame:
    """The occurrences of each class in batches of k, with column and batch; what is left of a class stays out.

    Ranks come from one global rank, so one common class is no single task's, and depend on no partitioning.
    rank: columns in order of (degree, vertices). rotate: shifted by batch. locality: ordered by vertices alone."""
    keys = [F.col("code"), F.array_min("vids")] if policy == "locality" else [F.col("code"), -F.col("max_deg"), -F.col("n_max_deg"), F.col("vids")]
    ranked = global_rank(chosen, keys, "__rank")
    starts = ranked.groupBy("code").agg(F.min("__rank").alias("__first"), F.count(F.lit(1)).alias("__all"))
    own = ranked.join(starts, "code").withColumn("__rank", F.col("__rank") - F.col("__first"))
    full = own.where(F.col("__rank") < F.col("__all") - F.col("__all") % k)
    batch = F.floor(F.col("__rank") / k)
    shift = batch if policy == "rotate" else F.lit(0)
    return full.withColumn("batch", batch.cast("long")).withColumn("col", ((F.col("__rank") + shift) % k).cast("int")).drop("__rank", "__first", "__all")


def append(placed: DataFrame, first_row: int, origin: str = "pattern") -> tuple[DataFrame, int]:
    """Mapping rows of placed occurrences, one for each position of each batch, and the next free row."""
    heads = placed.select("code", "batch", "n_v").distinct()
    starts = stage(heads.withColumn("__start", F.sum("n_v").over(Window.orderBy("code", "batch")) - F.col("n_v")), "batches")
    total = starts.agg(F.sum("n_v")).first()[0] or 0
    cells = placed.join(starts.drop("n_v"), ["code", "batch"]).select("__start", "col", F.posexplode("vids").alias("pos", "vid"))
    out = cells.select((F.lit(first_row) + F.col("__start") + F.col("pos")).cast("long").alias("row"), "col", "vid", F.lit(False).alias("is_dummy"), F.lit(origin).alias("origin"))
    return out, first_row + int(total)


def baseline(g: Graph, k: int, chooser: str | Chooser = "degree", seed: int = 0) -> DataFrame:
    """The baseline synthesis: as long as the chooser finds a pattern with k disjoint occurrences these are placed, one
    in each copy, and aligned; what it leaves is placed vertex by vertex. A chooser's name (degree, id, hash) stands for
    the pattern that can always be chosen, one vertex, in that order, all placed in one go."""
    if isinstance(chooser, str):
        return single_vertex(g, k, chooser, seed)
    live, parts, row = g, [], 0
    while (placed := chooser(live, k)) is not None:
        placed = stage(placed, "placed")
        if placed.isEmpty():
            break
        cells, row = append(placed, row)
        parts.append(stage(cells, "vm"))
        live = patterns.residual(live, parts[-1].select("vid"))
    if not live.vertices.isEmpty():
        parts.append(single_vertex_rest(live, g, k).withColumn("row", F.col("row") + row))
    return stage(reduce(DataFrame.unionByName, [p.select("row", "col", "vid", "is_dummy", "origin") for p in parts]), "vm")


def largest_star(size: int) -> Chooser:
    """A chooser: stars of `size` edges, around vertices of high degree first."""

    def choose(live: Graph, k: int) -> DataFrame | None:
        occ = stage(patterns.occurrences(live, size, covered=False).drop("elist"), "occ")
        star = f"{size + 1}:" + ",".join(f"0-{i}" for i in range(1, size + 1))
        return assign(rounds(occ.where(F.col("code") == star), [-F.col("max_deg"), -F.col("n_max_deg")]), k)

    return choose


def frequency(
    g: Graph,
    k: int,
    max_edges: int | None = None,
    policy: str = "rank",
    mode: str = "rounds",
    selection: str = "priority",
    cap_per_root: int | None = None,
    memo: bool = True,
    complete_rest: bool = True,
    search: str = "within",
    shared: dict | None = None,
) -> tuple[DataFrame, dict]:
    """The frequency synthesis: the mapping, and counters of the work.

    While some class has k disjoint occurrences these are placed, larger classes first; mode "rounds" selects over all
    classes at once, "sequential" one class and k occurrences at a time, as the method is told. Then deficient classes
    are completed, and single vertices fill the last rows by falling degree. Occurrences that touch a placed vertex
    go, and pieces that this leaves with fewer edges than a pattern become patterns. shared: a dict that keeps, over several
    syntheses of one graph, what their first selections have in common."""
    z = max_edges or patterns.default_max_edges(g)
    live = Graph(stage(g.vertices, "live"), stage(g.edges, "live"))
    degrees = stage(live.degrees(), "degrees")
    parts: list[DataFrame] = []
    counters = {"max_edges": z, "occurrences": 0, "steps": 0, "placed": 0}
    row = 0

    def put(placed: DataFrame) -> Graph:
        """Rows for what is placed, and the graph without it."""
        nonlocal row
        cells, row = append(placed, row)
        parts.append(stage(cells, "vm"))
        counters["steps"] += 1
        counters["placed"] += placed.count()
        return patterns.residual(live, parts[-1].select("vid"))

    def with_pieces(occ: DataFrame) -> DataFrame:
        if z > 1:
            pieces = patterns.named(patterns.cover(live, z), live.degrees()).drop("elist")
            occ = occ.unionByName(pieces.join(occ.select("occ_id"), "occ_id", "left_anti"))
        return stage(occ, "occ")

    # The first selection leaves little; what it is made from need not be written where components fit a task.
    first = within.selected(live, degrees, z, k, shared) if mode == "rounds" and selection == "priority" and not cap_per_root else None
    if first:
        chosen, counters["occurrences"], classes = first
        placed = stage(assign(chosen, k, policy), "placed")
        begun = not placed.isEmpty()
        if begun:
            live = put(placed)
        occ = stage(patterns.occurrences(live, z, degrees=degrees, classes=classes).drop("elist"), "occ")
        if begun:
            occ = with_pieces(occ)
    else:
        occ = None
        if cap_per_root:
            occ = within.capped(live, degrees, z, cap_per_root, patterns.small_classes(live, z, degrees) if z > 1 else [])
        if occ is None:
            occ = patterns.occurrences(live, z, cap_per_root, degrees=degrees).drop("elist")
        occ = stage(occ, "occ")
        counters["occurrences"] = occ.count()
    roots = stage(components(live), "roots")
    while True:
        common = occ.groupBy("code").count().where(F.col("count") >= k)
        eligible = stage(occ.join(common.select("code"), "code", "left_semi"), "eligible")
        placed = None
        if not eligible.isEmpty():
            if mode == "rounds":
                chosen = rounds(eligible, by_priority(), roots=roots) if selection == "priority" else greedy(eligible, roots=roots)
                placed = stage(assign(chosen, k, policy), "placed")
            if placed is None or placed.isEmpty():
                placed = _one_class(eligible, k, policy, selection, roots, whole=mode == "rounds")
        if placed is None:
            break
        live = put(placed)
        occ = with_pieces(patterns.prune(occ, parts[-1].select("vid")))
    if complete_rest and not occ.isEmpty():
        cells, row = _complete(live, occ, g, k, row, memo, counters, search)
        if cells is not None:
            parts.append(stage(cells, "vm"))
            live = patterns.residual(live, parts[-1].select("vid"))
    rest = live.vertices
    if not rest.isEmpty():
        # Degrees of the whole graph rank the last vertices.
        remaining = Graph(rest, g.edges)
        tail = single_vertex_rest(remaining, g, k)
        parts.append(tail.withColumn("row", F.col("row") + row))
    if not parts:
        return g.spark.createDataFrame([], VM), counters
    vm = parts[0]
    for p in parts[1:]:
        vm = vm.unionByName(p)
    return stage(vm.select("row", "col", "vid", "is_dummy", "origin"), "vm"), counters


def single_vertex_rest(rest: Graph, g: Graph, k: int) -> DataFrame:
    """One-vertex placement of what is left, padded: k may exceed what is left."""
    cells = pad(rest.vertices, k).join(g.degrees(), "vid", "left").withColumn("degree", F.coalesce("degree", F.lit(0)))
    ranked = global_rank(cells, [F.col("is_dummy"), F.col("degree").desc(), F.col("vid")])
    return ranked.select(
        F.floor(F.col("rank") / k).cast("long").alias("row"),
        (F.col("rank") % k).cast("int").alias("col"),
        "vid",
        "is_dummy",
        F.when(F.col("is_dummy"), "pad").otherwise("single").alias("origin"),
    )


def _one_class(eligible: DataFrame, k: int, policy: str, selection: str, roots: DataFrame, whole: bool) -> DataFrame | None:
    """The first class, in order of priority, that has k disjoint occurrences on its own; all its batches, or one.

    Every class is selected from on its own, but all in the same jobs; of two selections, by priority and by least
    conflict, a class takes the larger."""
    ways = [greedy(eligible, by=("code",), roots=roots)]
    if selection != "greedy":
        ways.insert(0, rounds(eligible, [-F.col("max_deg"), -F.col("n_max_deg")], by=("code",), roots=roots))
    most = eligible.groupBy("code").agg(F.max("max_deg").alias("m"))
    best: dict[str, tuple] = {}
    for way in ways:
        way = stage(way, "chosen")
        sizes = way.join(most, "code").groupBy("code", "n_e", "m").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("max_deg") == F.col("m")).alias("top"))
        for r in sizes.where(F.col("n") >= k).collect():  # one row per class
            if r["code"] not in best or r["n"] > best[r["code"]][1]:
                best[r["code"]] = ((-r["n_e"], -r["m"], -r["top"], r["code"]), r["n"], way)
    if not best:
        return None
    rank, _, way = min(best.values(), key=lambda x: x[0])
    placed = assign(way.where(F.col("code") == rank[3]), k, policy)
    return stage(placed if whole else placed.where("batch = 0"), "placed")


def _complete(live: Graph, occ: DataFrame, g: Graph, k: int, row: int, memo: bool, counters: dict, search: str = "within") -> tuple[DataFrame | None, int]:
    """Completion of the deficient classes; see complete.py for what comes to the driver."""
    known: dict[str, list[tuple[int, ...]]] = {}
    stats: dict[str, tuple[int, int]] = {}
    few = stage(rounds(occ, [-F.col("max_deg"), -F.col("n_max_deg")], by=("code",)), "few")
    first = few.withColumn("__n", F.row_number().over(Window.partitionBy("code").orderBy("occ_id"))).where(F.col("__n") <= k)
    for r in sorted(first.collect(), key=lambda r: (r["code"], r["occ_id"])):  # k a class at most
        known.setdefault(r["code"], []).append(tuple(r["vids"]))
        most, n = stats.get(r["code"], (0, 0))
        stats[r["code"]] = (most, n + 1) if r["max_deg"] == most else (max(most, r["max_deg"]), 1 if r["max_deg"] > most else n)
    need = sum(k * len(o[0]) for o in known.values() if o) + k
    found = _everywhere(live, known, k) if search == "global" else None
    held = sorted({v for os in [*known.values(), *(found or {}).values()] for o in os for v in o})
    spark = g.spark
    degrees = g.degrees()
    inside = degrees.join(spark.createDataFrame([(v,) for v in held], "vid long"), "vid")
    outside = degrees.join(live.vertices, "vid", "left_semi").orderBy(F.col("degree").desc(), "vid").limit(need)
    degree = {r["vid"]: r["degree"] for r in inside.unionByName(outside).collect()}
    pool = sorted(set(degree))
    rows, work = complete(known, stats, pool, degree, k, memo, found)
    counters |= {"completed": work.completed, "fillers": work.fillers, "tests": work.tests, "memo_hits": work.memo_hits}
    if not rows:
        return None, row
    cells = [(row + r, c, v, False, origin) for r, line in enumerate(rows) for c, (v, origin) in enumerate(line)]
    return spark.createDataFrame(cells, VM), row + len(rows)


def _everywhere(live: Graph, known: dict, k: int) -> dict[str, list[tuple[int, ...]]]:
    """The naive search: of every subpattern of the deficient classes up to k disjoint occurrences in the live graph."""
    wanted = {c for code in known for c, _ in shapes.shrink(code)} - {"1:"}
    out: dict[str, list[tuple[int, ...]]] = {}
    for size in sorted({len(shapes.template(c)[1]) for c in wanted}):
        occ = stage(patterns.occurrences(live, size, covered=False), "search")
        for code in sorted(c for c in wanted if len(shapes.template(c)[1]) == size):
            own = rounds(occ.where(F.col("code") == code), [-F.col("max_deg"), -F.col("n_max_deg")])
            out[code] = [tuple(r["vids"]) for r in own.orderBy("occ_id").limit(k).collect()]
    return out
