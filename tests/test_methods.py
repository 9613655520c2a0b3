"""Worked examples, bounds and invariants of the methods on small graphs."""

import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from mirrorgraph.model import Graph, canonical_edges, graph_of, pad
from mirrorgraph.operators import attack, cost, disjoint, exact, graphs, igraph, mapping, patterns, quotient, release, shapes, utility, verify
from mirrorgraph.operators.complete import complete
from mirrorgraph.plans.publish import publish

VM = "row long, col int, vid long, is_dummy boolean, origin string"


def vm_of(spark, rows):
    return spark.createDataFrame([(r, c, v, False, "") for r, line in enumerate(rows) for c, v in enumerate(line)], VM)


def pairs(df, *columns):
    return sorted(tuple(r[c] for c in columns) for r in df.collect())


def clean(df):
    return [r for r in df.collect() if r["violations"]]


def four_trees(spark):
    template = [(1, 2), (2, 3), (3, 4), (4, 5), (5, 6), (6, 7), (7, 8), (3, 9)]
    edges = [(4 * (a - 1) + c, 4 * (b - 1) + c) for a, b in template for c in range(1, 5)]
    vm = vm_of(spark, [[4 * r + c for c in range(1, 5)] for r in range(9)])
    return graph_of(spark, list(range(1, 37)), edges), vm, template


def test_four_trees_mapping_and_linkage(spark):
    g, vm, template = four_trees(spark)
    assert (1, 2) in pairs(mapping.h(vm, 0, 1), "src_vid", "dst_vid") and (7, 8) in pairs(mapping.h(vm, 2, 3), "src_vid", "dst_vid")
    assert not clean(verify.k_isomorphic(vm, g.edges, 4))
    assert all(r["broken_edges"] == r["fixed_vertices"] == 0 for r in verify.rotations(vm, g.edges, 4).collect())
    whole = tuple((a - 1, b - 1) for a, b in template)
    a, b = attack.Probe(whole, 2), attack.Probe(whole, 1)
    assert attack.candidates(g.edges, a).count() == 4
    link = attack.linkage(g.edges, a, b, 1).first()
    assert (link["pairs"], link["linked"], link["probability"]) == (16, 4, 0.25)
    assert attack.linkage(g.edges, a, attack.Probe(whole, 4), 2).first()["probability"] == 0.25
    assert attack.linkage(g.edges, a, attack.Probe(whole, 4), 1).first()["probability"] == 0
    assert not clean(verify.soundness(g, vm, {"a": a, "edge": attack.EDGE}, 4))
    torn = g.edges.where("not (src = 2 and dst = 6)")
    assert [(r["check"], r["violations"]) for r in clean(verify.k_isomorphic(vm, torn, 4))] == [("incomplete slot group", 1)]


def test_overlap_star(spark):
    rows = [("e1", [1, 2, 3], 3), ("e2", [3, 5, 7], 3), ("e3", [4, 5, 6], 3), ("e4", [7, 8, 9], 3)]
    occ = spark.createDataFrame(rows, "occ_id string, vids array<long>, n_v int")
    assert pairs(disjoint.conflicts(occ), "a", "b") == [("e1", "e2"), ("e2", "e3"), ("e2", "e4")]
    for chosen in (disjoint.exact(occ), disjoint.greedy(occ, "exact"), disjoint.greedy(occ)):
        assert pairs(chosen, "occ_id") == [("e1",), ("e3",), ("e4",)]
    first = occ.withColumn("p", F.when(F.col("occ_id") == "e2", 0).otherwise(1))
    assert pairs(disjoint.rounds(first, [F.col("p")]), "occ_id") == [("e2",)]


@pytest.mark.parametrize("objective,x,added", [("balanced", 2, 1), ("edit_only", 2, 1), ("add_all", 4, 5), ("delete_all", 0, 0)])
def test_surplus_cut(spark, objective, x, added):
    vm = vm_of(spark, [(1, 2, 3), (4, 5, 6), (7, 8, 9), (10, 11, 12)])
    g = graph_of(spark, list(range(1, 13)), [(1, 4), (2, 5), (3, 6), (4, 7), (5, 8), (7, 10), (1, 10)])
    _, c = igraph.complete_edges(g, vm, 3, objective)
    assert (c.x, c.added) == (x, added)
    if objective == "balanced":
        assert (c.gap, c.dropped_inside, c.edit_distance) == (-1, 2, 3)


def test_shortage_and_tie(spark):
    vm = vm_of(spark, [(1, 2), (3, 4), (5, 6)])
    g = graph_of(spark, list(range(1, 7)), [(1, 3), (2, 4), (3, 5), (1, 6), (2, 5)])
    template, c = igraph.complete_edges(g, vm, 2)
    assert (c.x, c.gap, c.edit_distance, c.crossing) == (2, -1, 3, 2) and verify.cut_bound(c.gap, c.crossing, c.sum_missing, 2) == (True, True)
    pub = igraph.materialise(template, vm, g.edges)
    assert pairs(pub, "src", "dst", "is_added") == [(1, 3, False), (2, 4, False), (3, 5, False), (4, 6, True)]
    assert cost.edit_distance(g.edges, pub).first()["edit_distance"] == 3
    tie = graph_of(spark, list(range(1, 7)), [(1, 3), (2, 4), (3, 5)])
    assert igraph.complete_edges(tie, vm, 2)[1].x == 1


def test_cut_equals_trying_all():
    rng = random.Random(1)
    for _ in range(2000):
        k = rng.randint(1, 6)
        missing = sorted(rng.randint(0, k - 1) for _ in range(rng.randint(0, 12)))
        crossing = rng.randint(0, 15)
        histogram = {m: missing.count(m) for m in set(missing)}
        m = sum(k - x for x in missing) + crossing
        best = min((abs(k * x - m), sum(missing[:x]) + sum(k - y for y in missing[x:]) + crossing) for x in range(len(missing) + 1))
        c = igraph.cut_of(histogram, crossing, k)
        assert (abs(c.gap), c.edit_distance) == best and all(verify.cut_bound(c.gap, crossing, sum(missing), k))


def test_worked_example_of_eight_components(spark):
    from mirrorgraph.catalog import eight_components

    p = publish(eight_components(spark), 2, "frequency", max_edges=5)
    c = p.cost.first()
    assert (c["n_e_pub"], c["added"], c["dropped_inside"], c["crossing"], c["edit_distance"], c["slot_groups"], c["sum_missing"]) == (40, 2, 1, 1, 4, 21, 3)
    assert p.vm.agg(F.count_distinct("row")).first()[0] == 23 and p.counters["completed"] == 1
    occ = patterns.occurrences(eight_components(spark), 5)
    by = {r["code"]: r for r in patterns.statistics(occ, disjoint.exact(occ)).collect()}
    star, spider = shapes.code_of([(0, i) for i in range(1, 6)])[0], shapes.code_of([(0, 1), (0, 2), (0, 3), (0, 4), (4, 5)])[0]
    assert by[star]["freq"] == 2 and by[spider]["freq"] == 6


def test_classes_by_size():
    everything = list(combinations(range(6), 2))
    for size, n in ((1, 1), (2, 1), (3, 3), (4, 5), (5, 12)):
        found = {shapes.code_of(list(e))[0] for e in combinations(everything, size) if shapes.connected(e)}
        assert len(found) == n


def test_canonical_form_ignores_names():
    rng = random.Random(4)
    for _ in range(200):
        edges = list({tuple(sorted(rng.sample(range(6), 2))) for _ in range(6)})
        if not shapes.connected(tuple(edges)):
            continue
        perm = rng.sample(range(50), 6)
        code, vids = shapes.code_of(edges)
        other, moved = shapes.code_of([(perm[a], perm[b]) for a, b in edges])
        assert code == other
        _, template = shapes.template(code)
        assert {tuple(sorted((moved[a], moved[b]))) for a, b in template} == {tuple(sorted((perm[a], perm[b]))) for a, b in edges}


def test_shrink_lists_every_connected_part():
    triangle = shapes.code_of([(0, 1), (1, 2), (0, 2)])[0]
    assert [c for c, _ in shapes.shrink(triangle)] == ["3:0-1,0-2"] * 3 + ["2:0-1"] * 3 + ["1:"] * 3
    assert shapes.contains(triangle, "2:0-1") and shapes.contains("2:0-1", triangle) is None


def test_completion_memo_changes_no_result():
    known = {c: [tuple(range(b, b + shapes.template(c)[0]))] for b, c in ((0, "4:0-1,0-2,0-3"), (10, "4:0-1,0-2,1-3"))}
    a, work = complete(known, {}, list(range(30)), {}, 3, True)
    b, _ = complete(known, {}, list(range(30)), {}, 3, False)
    assert len(a) == len(b) and work.placed >= 1
    cells = [v for line in a for v, _ in line]
    assert len(cells) == len(set(cells))


def random_graph(rng, n, m):
    every = list(combinations(range(n), 2))
    return rng.sample(every, min(m, len(every)))


def test_publication_invariants(spark):
    rng = random.Random(1)
    g = graph_of(spark, list(range(23)), random_graph(rng, 23, 30))
    for method, k, options in (("frequency", 3, {"max_edges": 2}), ("frequency", 2, {"max_edges": 3, "mode": "sequential", "selection": "greedy"}), ("single_vertex", 4, {}), ("single_hash", 5, {})):
        p = publish(g, k, method, **options)
        edges = igraph.materialise(p.template, p.vm)
        assert not clean(verify.k_isomorphic(p.vm, edges, k)) and not clean(verify.partition(g, p.vm))
        c = p.cost.first()
        assert cost.edit_distance(g.edges, edges).first()["edit_distance"] == c["edit_distance"]
        assert c["n_e_pub"] == edges.count() and c["edge_gap"] == c["n_e_pub"] - c["n_e"]
        assert c["edit_distance"] <= c["n_e"] + c["n_e_pub"]
        q = quotient.template_graph(p.template, p.vm)
        assert pairs(quotient.scale(utility.degree_distribution(q), k), "value", "n") == pairs(utility.degree_distribution(Graph(p.vm.select("vid"), edges)), "value", "n")


def test_heuristics_never_beat_the_optimum(spark):
    rng = random.Random(8)
    for _ in range(1):
        edges = random_graph(rng, 6, 7)
        g = graph_of(spark, list(range(6)), edges)
        for method in ("single_vertex", "frequency"):
            c = publish(g, 2, method).cost.first()
            assert (abs(c["edge_gap"]), c["edit_distance"]) >= exact.best(6, edges, 2)


def test_degenerate_graphs(spark):
    none = graph_of(spark, [1, 2, 3, 4, 5], [])
    p = publish(none, 2)
    assert p.cost.first()["n_e_pub"] == 0 and p.vm.where("is_dummy").count() == 1
    with pytest.raises(ValueError):
        publish(none, 6)
    messy = spark.createDataFrame([(1, 1), (1, 2), (2, 1), (1, 2), (None, 3)], "src long, dst long")
    assert pairs(canonical_edges(messy), "src", "dst") == [(1, 2)]
    clique = graph_of(spark, list(range(6)), list(combinations(range(6), 2)))
    assert publish(clique, 1, "single_vertex").cost.first()["edit_distance"] == 0
    assert publish(clique, 6, "single_vertex").cost.first()["n_e_pub"] == 0
    p = publish(clique, 3, max_edges=1)
    assert not clean(verify.k_isomorphic(p.vm, igraph.materialise(p.template, p.vm), 3))
    assert pad(none.vertices, 2).count() == 6


def test_neighbourhood_attack(spark):
    edges = [(0, i) for i in range(1, 8)] + [(8, 9), (9, 10)]
    g = graph_of(spark, list(range(11)), edges)
    star = attack.neighbourhood_probe(g, 0)
    assert len(star.edges) == 7
    found = {r["probe"]: r["n_candidates"] for r in attack.reidentify(g.edges, {"star": star, "part": attack.neighbourhood_probe(g, 0, partial=3), "edge": attack.EDGE, "triangle": attack.TRIANGLE}).collect()}
    assert found == {"star": 1, "part": 1, "edge": 11, "triangle": 0}


def test_churn_shares(spark):
    from mirrorgraph.operators import baselines

    ids = release.churn(spark.range(1000).select(F.col("id").alias("vid")))
    got = [round(r["share"], 4) for r in baselines.retain_deleted(ids).orderBy("release").collect()]
    assert got == [0, 0.0909, 0.1667, 0.2308, 0.2857, 0.3333, 0.375, 0.4118, 0.4444, 0.4737]
    assert release.id_size(10, 1000, 1000) == (10, 20.0)


def test_components_and_core(spark):
    g = graph_of(spark, list(range(12)), [(0, 1), (1, 2), (0, 2), (2, 3), (5, 6), (6, 7), (7, 8), (8, 9)])
    roots = dict(pairs(graphs.components(g), "vid", "root"))
    assert [roots[v] for v in range(12)] == [0, 0, 0, 0, 4, 5, 5, 5, 5, 5, 10, 11]
    assert pairs(graphs.kcore(g, 2).vertices, "vid") == [(0,), (1,), (2,)]
    assert {r["size"] for r in verify.largest_components(g, 1).collect()} == {5}


def test_full_path_lengths_equal_plain_searches(spark):
    import hashlib
    from collections import Counter

    from mirrorgraph import catalog

    g = catalog.copurchase(spark, "/root/testdata/sf0.001")
    near = {v: set() for (v,) in pairs(g.vertices, "vid")}
    for a, b in pairs(g.edges, "src", "dst"):
        near[a].add(b)
        near[b].add(a)
    order = sorted(near, key=lambda v: (hashlib.md5(f"0:{v}".encode()).hexdigest(), v))[:1000]
    want = Counter()
    for a, b in zip(order[::2], order[1::2], strict=False):
        far, level = {a: 0}, [a]
        while level:
            level = [w for v in level for w in near[v] if w not in far and far.setdefault(w, far[v] + 1)]
        want[float(far.get(b, -1))] += 1
    assert pairs(catalog.QUERIES["path_lengths_original"](spark, "/root/testdata/sf0.001"), "value", "n") == sorted(want.items())
    assert max(want) > 4


def test_registered_synthesis_places_patterns_of_the_default_size(spark):
    from mirrorgraph import catalog

    g, p = catalog.frequent(spark, "/root/testdata/sf0.001")
    assert p.counters["max_edges"] == patterns.default_max_edges(g) > 2


def test_large_components_of_equal_degrees_get_no_bound(spark):
    ring = lambda at, n: [(at + i, at + (i + 1) % n) for i in range(n)]
    a = ring(0, 14) + [(0, 7)]
    b = ring(20, 14) + [(20, 25)]
    one = verify.largest_components(graph_of(spark, [*range(14), *range(20, 34)], a + b), 2).first()
    assert (one["n_components"], one["n_isomorphic"], one["bound"], one["enough"]) == (2, None, None, None)
    small = verify.largest_components(graph_of(spark, [*range(5), *range(20, 25)], ring(0, 5) + ring(20, 5)), 2).first()
    assert (small["n_components"], small["n_isomorphic"], small["bound"]) == (2, 2, 0.5)


def test_largest_components_through_the_mapping(spark):
    ring = [(i, (i + 1) % 14) for i in range(14)]
    g = graph_of(spark, list(range(28)), ring + [(a + 14, b + 14) for a, b in ring])
    vm = vm_of(spark, [(i, i + 14) for i in range(14)])
    one = verify.largest_components(g, 2, vm=vm).first()
    assert (one["size"], one["n_components"], one["n_isomorphic"], one["bound"], one["enough"]) == (14, 2, 2, 0.5, True)


def test_stars_have_one_order():
    star = shapes.code_of([(0, i) for i in range(1, 13)])  # 12! orders of its leaves
    assert star[0] == "13:" + ",".join(f"0-{i}" for i in range(1, 13)) and star[1] == list(range(13))


def test_few_and_many_rows_are_settled_alike(spark, monkeypatch):
    rng = random.Random(14)
    rows = [(f"o{i}", rng.choice("ab"), sorted(rng.sample(range(15), 3)), 3, rng.randrange(3)) for i in range(50)]
    occ = spark.createDataFrame(rows, "occ_id string, code string, vids array<long>, n_v int, p int")
    g = graph_of(spark, list(range(40)), random_graph(rng, 40, 25))
    few = [pairs(disjoint.rounds(occ, [F.col("p")], by=by), "occ_id") for by in ((), ("code",))], pairs(graphs.components(g), "vid", "root")
    monkeypatch.setattr(disjoint, "LOCAL_ROWS", 0)
    monkeypatch.setattr(graphs, "LOCAL_ROWS", 0)
    many = [pairs(disjoint.rounds(occ, [F.col("p")], by=by), "occ_id") for by in ((), ("code",))], pairs(graphs.components(g), "vid", "root")
    assert few == many


def test_selection_by_class_is_selection_of_each_class(spark):
    rng = random.Random(6)
    rows = [(f"o{i}", rng.choice("ab"), sorted(rng.sample(range(12), 3)), 3, rng.randrange(4)) for i in range(60)]
    occ = spark.createDataFrame(rows, "occ_id string, code string, vids array<long>, n_v int, p int")
    both = pairs(disjoint.rounds(occ, [F.col("p")], by=("code",)), "occ_id")
    each = [x for c in "ab" for x in pairs(disjoint.rounds(occ.where(F.col("code") == c), [F.col("p")]), "occ_id")]
    assert both == sorted(each)


def test_baseline_with_a_chooser(spark):
    from mirrorgraph.operators import synth

    star = [(10 * i, 10 * i + j) for i in range(4) for j in (1, 2)]
    g = graph_of(spark, [10 * i + j for i in range(4) for j in range(3)], star)
    vm = synth.baseline(g, 4, synth.largest_star(2))
    assert {r["origin"] for r in vm.collect()} == {"pattern"} and not clean(verify.partition(g, vm))
    template, c = igraph.complete_edges(g, vm, 4)
    assert c.edit_distance == 0 and not clean(verify.k_isomorphic(vm, igraph.materialise(template, vm), 4))


def test_memo_changes_no_row():
    known = {c: [tuple(range(b, b + shapes.template(c)[0]))] for b, c in ((0, "4:0-1,0-2,0-3"), (10, "4:0-1,0-2,1-3"), (20, "3:0-1,0-2"))}
    a, with_memo = complete(known, {}, list(range(40)), {}, 3, True)
    b, without = complete(known, {}, list(range(40)), {}, 3, False)
    assert a == b and with_memo.tests <= without.tests


def test_measures_of_the_frequency_method_equal_plain_counts(spark):
    """The published graph of the registered experiments, measured anew from its edges."""
    from collections import Counter

    from mirrorgraph import catalog

    sf = "/root/testdata/sf0.001"
    _, vm, _, _, pub, _ = catalog.published(spark, sf, 10, method="frequency")
    near = {v: set() for (v,) in pairs(vm, "vid")}
    for a, b in pairs(pub.edges, "src", "dst"):
        near[a].add(b)
        near[b].add(a)
    got = pairs(catalog.QUERIES["degree_distribution_frequency"](spark, sf), "value", "n")
    assert got == sorted(Counter(float(len(x)) for x in near.values()).items())
    share = lambda x: sum(b in near[a] for a, b in combinations(sorted(x), 2)) * 2 / (len(x) * (len(x) - 1)) if len(x) > 1 else 0.0
    got = pairs(catalog.QUERIES["clustering_frequency"](spark, sf), "value", "n")
    assert got == sorted(Counter(round(share(x), 2) for x in near.values()).items())


def test_effort_of_a_run():
    fine = {"n_e": 10, "n_e_pub": 10, "added": 4, "edit_distance": 9}
    assert [v for _, v in verify.effort(23, 5, 5, fine)] == [0, 0]
    assert [v for _, v in verify.effort(23, 5, 6, fine | {"edit_distance": 21})] == [1, 1]
