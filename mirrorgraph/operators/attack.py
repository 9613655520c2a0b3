"""The adversary: probes (a connected graph with a marked vertex), candidates, and what they give away."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, stage
from .graphs import components, neighbourhood


@dataclass(frozen=True)
class Probe:
    """Edges over small numbers and the marked one."""

    edges: tuple[tuple[int, int], ...]
    mark: int = 0


EDGE = Probe(((0, 1),))
WEDGE = Probe(((0, 1), (0, 2)))
TRIANGLE = Probe(((0, 1), (0, 2), (1, 2)))
STAR3 = Probe(((0, 1), (0, 2), (0, 3)))


def plan_order(probe: Probe) -> list[tuple[int, int]]:
    """The probe's edges from its mark outwards, closing edges as soon as both ends are placed, denser ends first."""
    degree: dict[int, int] = {}
    for a, b in probe.edges:
        degree[a] = degree.get(a, 0) + 1
        degree[b] = degree.get(b, 0) + 1
    left, placed, out = list(probe.edges), {probe.mark}, []
    while left:
        touching = [e for e in left if placed & set(e)]
        if not touching:
            raise ValueError("the probe is not connected")
        e = min(touching, key=lambda x: (not placed >= set(x), -max(degree[x[0]], degree[x[1]]), x))
        left.remove(e)
        out.append(e if e[0] in placed else (e[1], e[0]))
        placed |= set(e)
    return out


def candidates(edges: DataFrame, probe: Probe) -> DataFrame:
    """(vid): vertices that can play the mark in some occurrence. One join per probe edge; vertices of too small a
    degree go first, and what an open star needs besides its degree is no join at all."""
    both = edges.select(F.col("src").alias("vid"), F.col("dst").alias("nbr")).unionByName(edges.select(F.col("dst").alias("vid"), F.col("src").alias("nbr")))
    degree: dict[int, int] = {}
    for a, b in probe.edges:
        degree[a] = degree.get(a, 0) + 1
        degree[b] = degree.get(b, 0) + 1
    sizes = both.groupBy("vid").count()
    if all(probe.mark in e for e in probe.edges):
        return sizes.where(F.col("count") >= len(probe.edges)).select("vid")
    fits = {d: sizes.where(F.col("count") >= d).select("vid") for d in set(degree.values())}
    now = fits[degree[probe.mark]].select(F.col("vid").alias(f"v{probe.mark}"))
    placed = [probe.mark]
    for a, b in plan_order(probe):
        step = both.select(F.col("vid").alias(f"v{a}"), F.col("nbr").alias(f"v{b}"))
        if b in placed:
            now = now.join(step, [f"v{a}", f"v{b}"], "left_semi")
        else:
            ok = fits[degree[b]].select(F.col("vid").alias(f"v{b}"))
            now = now.join(step, f"v{a}").join(ok, f"v{b}", "left_semi")
            for other in placed:
                if other != a:
                    now = now.where(F.col(f"v{b}") != F.col(f"v{other}"))
            placed.append(b)
    return now.select(F.col(f"v{probe.mark}").alias("vid")).distinct()


def reidentify(edges: DataFrame, probes: dict[str, Probe]) -> DataFrame:
    """(probe, n_candidates, probability); no candidate gives a null probability."""
    out = None
    for name, probe in probes.items():
        n = candidates(edges, probe).agg(F.count(F.lit(1)).alias("n_candidates"))
        part = n.select(F.lit(name).alias("probe"), "n_candidates", F.when(F.col("n_candidates") > 0, 1 / F.col("n_candidates")).alias("probability"))
        out = part if out is None else out.unionByName(part)
    return out


def neighbourhood_probe(g: Graph, v: int, d: int = 1, partial: int | None = None, seed: int = 0) -> Probe:
    """What lies within d hops of v as a probe; partial: only so many of its edges, connected, by hash."""
    import hashlib

    edges = [(r["src"], r["dst"]) for r in neighbourhood(g, v, d).edges.collect()]  # one vertex's neighbourhood
    if partial is not None:
        edges.sort(key=lambda e: hashlib.md5(f"{seed}:{e}".encode()).hexdigest())
        kept, seen = [], {v}
        while len(kept) < partial:
            near = [e for e in edges if e not in kept and seen & set(e)]
            if not near:
                break
            kept.append(near[0])
            seen |= set(near[0])
        edges = kept
    names = {v: 0}
    for e in edges:
        for w in e:
            names.setdefault(w, len(names))
    return Probe(tuple((names[a], names[b]) for a, b in edges), 0)


def distances(edges: DataFrame, sources: DataFrame, most: int | None = None) -> DataFrame:
    """(source, vid, dist) from every source (vid): breadth first, one join a level."""
    both = stage(edges.select(F.col("src").alias("vid"), F.col("dst").alias("nbr")).unionByName(edges.select(F.col("dst").alias("vid"), F.col("src").alias("nbr"))), "adj")
    level = stage(sources.select(F.col("vid").alias("source"), "vid", F.lit(0).alias("dist")), "bfs")
    seen, d = level, 0
    while most is None or d < most:
        d += 1
        step = level.join(both, "vid").select("source", F.col("nbr").alias("vid")).distinct()
        level = stage(step.join(seen.select("source", "vid"), ["source", "vid"], "left_anti").withColumn("dist", F.lit(d)), "bfs")
        if level.isEmpty():
            break
        seen = seen.unionByName(level)
    return seen


def pair_distances(g: Graph, pairs: DataFrame, most: int | None = None) -> DataFrame:
    """(a, b, dist) of those pairs that a path (of up to `most` edges) joins: breadth first from both ends in turn, for all pairs
    at once. While two balls do not meet their ends are farther apart than both radii, so where they first meet is the length.

    Pairs of different components have no path, which needs no search. A vertex has one row, with a bit for each pair whose
    search has reached it, so a level costs what the edges at its front cost, however many pairs there are; a pair that is
    settled is searched for no further. The pairs come to the driver, as many as are asked for."""
    roots = components(g)
    at_a, at_b = (roots.select(F.col("vid").alias(end), F.col("root").alias(f"__{end}")) for end in "ab")
    joined = stage(pairs.distinct().join(at_a, "a").join(at_b, "b").where("__a = __b").select("a", "b", F.col("__a").alias("root")), "open")
    asked = sorted((r["a"], r["b"]) for r in joined.select("a", "b").collect())
    found = {(a, b): 0 for a, b in asked if a == b}
    asked = [p for p in asked if p not in found]
    words = range(-(-len(asked) // 63))
    # Only components that hold a pair are searched.
    inside = g.edges.join(roots.select(F.col("vid").alias("src"), "root"), "src").join(joined.select("root").distinct(), "root", "left_semi")
    both = stage(Graph(g.vertices, inside.select("src", "dst")).adjacency(), "adj")
    schema = "vid long, " + ", ".join(f"m{w} long" for w in words)
    merged = lambda df: df.groupBy("vid").agg(*(F.bit_or(f"m{w}").alias(f"m{w}") for w in words))
    met = lambda x, y, w: F.col(f"{x}.m{w}").bitwiseAND(F.col(f"{y}.m{w}"))
    level, seen, d = [], [], 0
    for end in (0, 1) if asked else ():
        rows = [(p[end], *(1 << i % 63 if i // 63 == w else 0 for w in words)) for i, p in enumerate(asked)]
        level.append(stage(merged(g.spark.createDataFrame(rows, schema)), "bfs"))
    seen = list(level)
    left = [sum(1 << i % 63 for i in range(len(asked)) if i // 63 == w) for w in words]
    while any(left) and (most is None or d < most):
        side, d = d % 2, d + 1
        step = merged(level[side].join(both, "vid").select(F.col("nbr").alias("vid"), *(f"m{w}" for w in words)))
        # Bits of searches that are still open, at vertices that they had not reached.
        new = [F.col(f"x.m{w}").bitwiseAND(F.bitwise_not(F.coalesce(f"y.m{w}", F.lit(0).cast("long")))).bitwiseAND(F.lit(left[w]).cast("long")).alias(f"m{w}") for w in words]
        fresh = step.alias("x").join(seen[side].alias("y"), "vid", "left").select("vid", *new)
        level[side] = stage(fresh.where(" or ".join(f"m{w} <> 0" for w in words)), "bfs")
        hits = level[side].alias("x").join(seen[1 - side].alias("y"), "vid").agg(*(F.bit_or(met("x", "y", w)) for w in words)).first()
        for i, pair in enumerate(asked):
            if pair not in found and (hits[i // 63] or 0) >> i % 63 & 1:
                found[pair] = d
                left[i // 63] &= ~(1 << i % 63)
        if any(left):
            seen[side] = stage(merged(seen[side].unionByName(level[side])), "seen")
    return g.spark.createDataFrame([(*pair, n) for pair, n in found.items()], "a long, b long, dist int")


def linkage(edges: DataFrame, a: Probe, b: Probe, length: int | None = None) -> DataFrame:
    """(pairs, linked, probability): of all pairs of candidates, those at distance `length` (joined at all, if None).
    A vertex is no pair with itself."""
    ca, cb = stage(candidates(edges, a), "ca"), stage(candidates(edges, b), "cb")
    n_a, n_b = ca.count(), cb.count()
    same = ca.join(cb, "vid").count()
    pairs = n_a * n_b - same
    if length is None:  # components tell it, without any search
        ends = edges.select(F.explode(F.array("src", "dst")).alias("vid")).distinct()
        roots = components(Graph(ends, edges))
        per = [c.join(roots, "vid").groupBy("root").agg(F.count(F.lit(1)).alias(n)) for c, n in ((ca, "n_a"), (cb, "n_b"))]
        linked = per[0].join(per[1], "root").agg((F.coalesce(F.sum(F.col("n_a") * F.col("n_b")), F.lit(0)) - same).alias("linked"))
    else:
        few, other = (ca, cb) if n_a <= n_b else (cb, ca)  # distances are the same both ways
        near = distances(edges, few, length).where(F.col("dist") == length)
        linked = near.join(other, "vid").agg(F.count(F.lit(1)).alias("linked"))
    p = F.col("linked") / pairs if pairs else F.lit(None).cast("double")
    return linked.select(F.lit(pairs).cast("long").alias("pairs"), F.col("linked").cast("long").alias("linked"), p.alias("probability"))


def degree_classes(g: Graph) -> DataFrame:
    """(degree, n, probability): what knowing only a degree gives away."""
    return g.degrees().groupBy("degree").agg(F.count(F.lit(1)).alias("n")).withColumn("probability", 1 / F.col("n"))


def plant(g: Graph, probe: Probe, targets: list[int], first_id: int) -> tuple[Graph, dict[int, int]]:
    """The graph with an attacker's pattern: new vertices from first_id, wired as the probe, each marked copy linked to
    one target. Also the new vertex that stands for each probe vertex."""
    names = sorted({v for e in probe.edges for v in e})
    ids = {v: first_id + i for i, v in enumerate(names)}
    new = [(min(ids[a], ids[b]), max(ids[a], ids[b])) for a, b in probe.edges]
    new += [(min(t, ids[probe.mark]), max(t, ids[probe.mark])) for t in targets]
    spark = g.spark
    vertices = g.vertices.unionByName(spark.createDataFrame([(v,) for v in ids.values()], "vid long"))
    return Graph(vertices, g.edges.unionByName(spark.createDataFrame(new, "src long, dst long"))), ids


def intersect(releases: list[DataFrame]) -> DataFrame:
    """(vid): ids that are candidates in every release."""
    out = releases[0].select("vid")
    for r in releases[1:]:
        out = out.intersect(r.select("vid"))
    return out


def k_security(edges: DataFrame, a: Probe, b: Probe, length: int, k: int) -> DataFrame:
    """(part, probability, secure): content and linkage of a pair of probes against 1/k."""
    content = reidentify(edges, {"content a": a, "content b": b}).select(F.col("probe").alias("part"), "probability")
    link = linkage(edges, a, b, length).select(F.lit("linkage").alias("part"), "probability")
    return content.unionByName(link).withColumn("secure", F.coalesce(F.col("probability") <= 1 / k + 1e-12, F.lit(True)))
