"""Queries that publish or measure one graph several times make it once."""

from types import SimpleNamespace

from mirrorgraph import catalog
from mirrorgraph.model import Published, graph_of
from mirrorgraph.sources import build


def small(spark):
    return graph_of(spark, list(range(12)), [(0, 1), (1, 2), (2, 3), (3, 4), (4, 5), (0, 5)])


def test_publications_of_one_graph_read_the_tables_once(spark, monkeypatch):
    made, asked = [], []
    monkeypatch.setitem(build.GRAPHS, "coline", lambda s, d: made.append(d) or small(s))

    def publish(g, k, method, **options):
        asked.append((g, options["shared"]))
        return Published(None, g.edges, g.edges.limit(1), {})

    monkeypatch.setattr(catalog, "publish", publish)
    assert catalog.QUERIES["column_policies"](spark, "shared once").count() == 3
    for k in (5, 10):
        catalog.frequent(spark, "shared once", k, "coline")
    assert made == ["shared once"] and len(asked) == 5
    assert len({id(g) for g, _ in asked}) == 1 and len({id(shared) for _, shared in asked}) == 1


def test_experiment_of_utility_makes_every_version_once(spark, monkeypatch):
    g, made = small(spark), []
    monkeypatch.setattr(build, "copurchase", lambda s, d: made.append("graph") or g)
    monkeypatch.setattr(build, "GRAPHS", {"copurchase": build.copurchase})
    frequent = lambda s, d, k, name: made.append("frequency") or (build.copurchase(s, d), SimpleNamespace(vm=catalog.mapping.single_vertex(g, k), template=g.edges.select(catalog.F.col("src").alias("row_lo"), catalog.F.col("dst").alias("row_hi")).limit(0), cost=None))
    monkeypatch.setattr(catalog, "frequent", frequent)
    monkeypatch.setattr(catalog, "MEASURES", {n: catalog.utility.degree_distribution for n in ("a", "b")})
    assert catalog.QUERIES["experiment_utility_k10"](spark, "none").count() == 6
    assert made == ["frequency", "graph"]
