"""Occurrences counted and selected within components: the same as what enumeration and rounds over tables give."""

import random

import numpy as np
from pyspark.sql import functions as F

from mirrorgraph.model import graph_of
from mirrorgraph.operators import disjoint, graphs, patterns, synth, within
from mirrorgraph.operators.disjoint import rounds
from mirrorgraph.operators.ranks import global_rank


def mixed(spark, seed=3):
    """Two larger components, and small ones of fewer edges than a pattern."""
    rng = random.Random(seed)
    edges = {tuple(sorted(rng.sample(range(base, base + 40), 2))) for base in (0, 100) for _ in range(60)}
    edges |= {(200 + 10 * i, 201 + 10 * i) for i in range(3)} | {(300 + 10 * i + j, 301 + 10 * i + j) for i in range(2) for j in range(2)}
    return graph_of(spark, sorted({v for e in edges for v in e} | {900, 901}), sorted(edges))


def test_selection_within_components_equals_rounds_over_all_occurrences(spark):
    g = mixed(spark)
    for z, k in ((3, 3), (4, 2)):
        occ = patterns.occurrences(g, z).drop("elist").cache()
        common = occ.groupBy("code").count().where(F.col("count") >= k).select("code")
        want = rounds(occ.join(common, "code", "left_semi"), synth.by_priority())
        chosen, total, classes = within.selected(g, g.degrees(), z, k)
        assert total == occ.count() and {n for _, n in classes} == {1, 2}
        order = [f.name for f in chosen.schema]
        assert sorted(map(tuple, chosen.collect())) == sorted(map(tuple, want.select(order).collect()))


def test_synthesis_writes_only_what_is_left_after_the_first_selection(spark, monkeypatch):
    g, written = mixed(spark, 5), []
    keep = synth.stage

    def noted(df, tag="stage"):
        out = keep(df, tag)
        if tag == "occ":
            written.append(out.count())
        return out

    monkeypatch.setattr(synth, "stage", noted)
    vm, counters = synth.frequency(g, 2, max_edges=3)
    assert written and max(written) * 5 < counters["occurrences"]
    monkeypatch.setattr(within, "LOCAL_EDGES", -1)  # over tables
    again, same = synth.frequency(g, 2, max_edges=3)
    assert same == counters and sorted(map(tuple, again.collect())) == sorted(map(tuple, vm.collect()))
    assert max(written) == counters["occurrences"]


def test_large_components_are_counted_in_shares(spark, monkeypatch):
    g, degrees = mixed(spark), mixed(spark).degrees()
    once, total, classes = within.selected(g, degrees, 3, 3)
    monkeypatch.setattr(within, "SHARED_EDGES", 1)
    parts, keep = [], within.stage
    monkeypatch.setattr(within, "stage", lambda df, tag="stage": parts.append((tag, keep(df, tag))) or parts[-1][1])
    again, same, alike = within.selected(g, degrees, 3, 3)
    assert (same, sorted(alike)) == (total, sorted(classes)) and sorted(map(tuple, again.collect())) == sorted(map(tuple, once.collect()))
    occ = patterns.occurrences(g, 3, covered=False)
    counted = dict(parts)["counts"].where("n_e = 3").groupBy("code").agg(F.sum("n").alias("n"))
    assert dict(map(tuple, counted.collect())) == dict(map(tuple, occ.groupBy("code").count().collect()))


def test_only_sets_with_the_asked_number_of_vertices_of_highest_degree_are_formed():
    rng = np.random.default_rng(0)
    edges = np.unique(np.sort(rng.integers(0, 60, (150, 2)), 1), axis=0)
    edges = edges[edges[:, 0] != edges[:, 1]]
    degree = np.bincount(edges.ravel(), minlength=60)
    part = within.Part(edges[:, 0], edges[:, 1], degree[edges[:, 0]], degree[edges[:, 1]], np.zeros(len(edges), np.int64))
    d = int(np.sort(degree)[-8])
    top = part.degree[:-1] == d
    every = np.ones(len(edges), bool)
    starts = top[part.a] | top[part.b]
    formed = np.concatenate(list(part.sets(4, every, starts)))
    held = np.array([len({v for e in row for v in (part.a[e], part.b[e]) if top[v]}) for row in formed])
    for n in range(1, 6):
        own = np.concatenate([np.zeros((0, 4), int), *part.sets(4, every, starts, None, top, n)])
        assert sorted(map(tuple, own.tolist())) == sorted(map(tuple, formed[held == n].tolist()))


def test_enumeration_under_a_cap_within_components_equals_that_over_tables(spark, monkeypatch):
    g = mixed(spark, 7)
    pairs = spark.createDataFrame([(1, 2), (-5, 2**40), (0, 0)], "a long, b long").select("a", "b", F.xxhash64("a", "b").alias("h")).toPandas()
    assert within.xxhash64(pairs["b"].to_numpy(), within.xxhash64(pairs["a"].to_numpy())).tolist() == pairs["h"].tolist()
    degrees, classes = g.degrees(), patterns.small_classes(g, 4, g.degrees())
    want = patterns.occurrences(g, 4, 3, degrees=degrees, classes=classes).drop("elist")
    rows = sorted(map(tuple, want.select(within.OCC_NAMES).collect()))
    for batch in (within.CAPPED_BATCH, 50):
        monkeypatch.setattr(within, "CAPPED_BATCH", batch)
        got = within.capped(g, degrees, 4, 3, classes)
        assert sorted(map(tuple, got.collect())) == rows and {r[3] for r in rows} == {1, 2, 4}


def test_synthesis_under_a_cap_joins_no_edge_sets(spark, monkeypatch):
    g, sizes = mixed(spark, 5), []
    keep = patterns.edge_sets
    monkeypatch.setattr(patterns, "edge_sets", lambda edges, z, cap=None: sizes.append(z) or keep(edges, z, cap))
    vm, counters = synth.frequency(g, 2, max_edges=3, cap_per_root=4)
    assert not sizes and counters["placed"] and vm.where("not is_dummy").count() == g.vertices.count()


def test_many_occurrences_are_selected_by_component_and_pruned_in_place(spark, monkeypatch):
    g = mixed(spark)
    occ = patterns.occurrences(g, 3).drop("elist").cache()
    roots = graphs.components(g).cache()
    want = [sorted(r["occ_id"] for r in rounds(occ, synth.by_priority(), by=by).collect()) for by in ((), ("code",))]
    monkeypatch.setattr(disjoint, "LOCAL_ROWS", -1)
    monkeypatch.setattr(disjoint.F, "min_by", None)  # over tables
    got = [sorted(r["occ_id"] for r in rounds(occ, synth.by_priority(), by=by, roots=roots).collect()) for by in ((), ("code",))]
    assert got == want
    gone = g.vertices.where("vid % 7 = 0")
    near = patterns.prune(occ, gone).count()
    monkeypatch.setattr(patterns, "SENT_ROWS", -1)
    assert 0 < near < occ.count() and patterns.prune(occ, gone).count() == near


def test_single_edges_are_selected_in_one_task_whatever_their_component(spark, monkeypatch):
    g = mixed(spark)
    want = rounds(patterns.occurrences(g, 1), synth.by_priority())
    monkeypatch.setattr(within, "LOCAL_EDGES", -1)
    chosen, total, classes = within.selected(g, g.degrees(), 1, 2)
    assert (total, classes) == (g.edges.count(), [])
    assert sorted(map(tuple, chosen.collect())) == sorted(map(tuple, want.select(within.OCC_NAMES).collect()))


def test_sets_of_all_sizes_come_from_one_enumeration():
    rng = random.Random(11)
    edges = sorted({tuple(sorted(rng.sample(range(25), 2))) for _ in range(50)})
    src, dst = np.array(edges).T
    none = np.zeros(len(src), np.int64)
    part = within.Part(src, dst, none, none, none)
    every = np.ones(len(src), bool)
    got = [tuple(x) for sets in part.sets(4, every, every, shorter=True) for x in sets.tolist()]
    want = [tuple(x) for size in (1, 2, 3, 4) for sets in part.sets(size, every, every) for x in sets.tolist()]
    assert len(got) == len(set(got)) and sorted(got) == sorted(want)
    calls = []
    part.sets = lambda *a, keep=part.sets, **b: calls.append(a) or keep(*a, **b)
    assert sum(n for _, size, _, n in part.counts(4) if size == 4) == sum(len(x) == 4 for x in want) and len(calls) == 1


def test_tasks_follow_the_data_and_large_components_are_dealt_evenly(spark):
    sizes = spark.createDataFrame([(i, 1000 + i) for i in range(8)] + [(100 + i, 2) for i in range(50)], "root long, count long")
    tasks = {r["root"]: r["task"] for r in within._tasks(sizes, 4, 8128).collect()}
    assert len(tasks) == 58 and {sum(tasks[i] == t for i in range(8)) for t in range(4)} == {2}
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "64")
    try:
        ranked = global_rank(spark.range(1000).select((999 - F.col("id")).alias("vid")), [F.col("vid")])
        assert ranked.where("rank <> vid").isEmpty() and len(ranked.inputFiles()) <= 8
        chosen = within.selected(mixed(spark), mixed(spark).degrees(), 3, 3)[0]
        assert chosen.count() and len(chosen.inputFiles()) <= 16
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_publications_of_one_graph_share_the_counts_of_its_first_selection(spark, monkeypatch):
    g, counted, keep = mixed(spark, 5), [], within._counted
    monkeypatch.setattr(within, "_counted", lambda *a: counted.append(a) or keep(*a))
    shared: dict = {}
    degrees = g.degrees()
    within.selected(g, degrees, 2, 3, shared)
    again, total, classes = within.selected(g, degrees, 2, 2, shared)
    assert len(counted) == 1
    alone, same, alike = within.selected(g, degrees, 2, 2)
    assert (total, classes) == (same, alike) and sorted(map(tuple, again.collect())) == sorted(map(tuple, alone.collect()))


def dense(n=9):
    src, dst = np.array([(a, b) for a in range(n) for b in range(a + 1, n) if (a * b) % 5]).T
    degree = np.bincount(np.concatenate([src, dst]), minlength=n)
    return within.Part(src, dst, degree[src], degree[dst], np.zeros(len(src), np.int64))


def test_enumeration_holds_batches_however_many_sets_start_from_an_edge(monkeypatch):
    part = dense()
    every = np.ones(len(part.src), bool)
    want = sorted(map(tuple, np.concatenate(list(part.sets(5, every, every))).tolist()))
    monkeypatch.setattr(within, "BATCH", 300)
    batches = [x.tolist() for x in part.sets(5, every, every)]
    assert max(map(len, batches)) < 400 < max(np.bincount([x[0] for x in want]))
    assert sorted(tuple(x) for own in batches for x in own) == want and len(set(want)) == len(want)


def test_selection_holds_some_occurrences_at_once_and_takes_the_same(monkeypatch):
    part = dense()
    every = np.ones(len(part.src), bool)
    for size, codes in ((2, None), (4, None), (4, 1)):
        found = sorted({part.name(int(x))[0] for sets in part.sets(size, every, every) for x in part.shapes(sets)[1]})
        wanted = {size: set(found[-codes:] if codes else found)}
        monkeypatch.setattr(within, "HELD", 10**9)
        want = list(part.chosen(wanted))
        monkeypatch.setattr(within, "HELD", 20)
        groups, more = part._first(part.sets(size, every, every), wanted[size])
        assert more and 0 < sum(len(rows) for parts in groups.values() for rows, _ in parts) <= 20
        assert list(part.chosen(wanted)) == want and want


def test_a_dense_component_of_few_edges_is_counted_in_shares(spark, monkeypatch):
    part = dense()
    g = graph_of(spark, range(9), list(zip(part.src.tolist(), part.dst.tolist(), strict=True)))
    seen, keep = [], within.stage
    monkeypatch.setattr(within, "stage", lambda df, tag="stage": seen.append((tag, df)) or keep(df, tag))
    once = within._counted(g, g.degrees(), 4)
    monkeypatch.setattr(within, "SHARED_SETS", 1000)
    again = within._counted(g, g.degrees(), 4)
    assert once[1:] == again[1:] and sum(once[1].values()) == patterns.edge_sets(g.edges, 4).count()
    rows = [df.where("n_e = 4").count() for tag, df in seen if tag == "counts"]
    assert rows[0] == rows[1] and not [df for tag, df in seen if tag == "sizes"][0].where("sets < 1000").count()
