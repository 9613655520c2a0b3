"""No query bounds the enumeration of patterns."""

from mirrorgraph import catalog
from mirrorgraph.model import Graph, Published, graph_of
from mirrorgraph.operators import patterns
from mirrorgraph.sources import build

SF = "/root/testdata/sf0.001"


def noted(spark, monkeypatch, name):
    """What a query asks of the frequency method: graph and options."""
    g = graph_of(spark, list(range(12)), [(0, 1), (1, 2), (2, 3), (3, 4), (4, 5), (0, 5)])
    vm = catalog.mapping.single_vertex(g, 3)
    template, c = catalog.igraph.complete_edges(g, vm, 3)
    account = spark.createDataFrame([catalog.cost.row(c, 12)], catalog.cost.SCHEMA)
    asked = []

    def publish(of, k, method, **options):
        asked.append((k, {o: v for o, v in options.items() if o not in ("shared", "max_edges") and v is not None}))
        return Published(vm, template, account, {"max_edges": 1, "occurrences": 6, "steps": 0})

    monkeypatch.setattr(build, "GRAPHS", {n: lambda s, d: g for n in build.GRAPHS})
    monkeypatch.setattr(catalog, "publish", publish)
    catalog.QUERIES[name](spark, f"noted {name}")
    return asked


def test_experiment_of_cost_bounds_no_enumeration(spark, monkeypatch):
    assert noted(spark, monkeypatch, "experiment_cost_k10") == [(10, {})] * 3


def test_experiment_of_run_time_bounds_no_enumeration(spark, monkeypatch):
    assert noted(spark, monkeypatch, "experiment_runtime") == [(5, {}), (10, {}), (20, {}), (10, {})]


def test_cosupply_is_published_from_all_of_its_occurrences(spark):
    g = build.cosupply(spark, SF)
    g = Graph(g.vertices.cache(), g.edges.cache())
    every = patterns.occurrences(g, patterns.default_max_edges(g)).count()
    rows = catalog.QUERIES["synth_frequency_mapping_cosupply_checks"](spark, SF).collect()
    assert catalog.frequent(spark, SF, 10, "cosupply")[1].counters["occurrences"] == every > 17_000
    assert len(rows) == 7 and not any(r["violations"] for r in rows)
