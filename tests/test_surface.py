"""Sources, SQL surface, content and baselines on small inputs."""

from pyspark.sql import functions as F

from mirrorgraph.functions import surface
from mirrorgraph.model import graph_of
from mirrorgraph.operators import baselines, payload, release, utility
from mirrorgraph.operators.ranks import global_rank
from mirrorgraph.plans.publish import publish
from mirrorgraph.sources import build, edgelist


def test_edge_list_text(spark, tmp_path):
    (tmp_path / "edges.txt").write_text("# a comment\n1 2\n2\t1\n 3,2 \n\n4 4\n")
    assert sorted(map(tuple, edgelist.read(spark, str(tmp_path / "edges.txt")).collect())) == [(1, 2), (2, 3)]


def test_data_source(spark):
    edgelist.register(spark)
    got = spark.read.format("edgelist").option("pairs", "2-1 2-3").option("parts", "3").load()
    assert sorted(map(tuple, got.collect())) == [(1, 2), (2, 3)]


def test_sql_surface(spark):
    g = graph_of(spark, [1, 2, 3, 4], [(1, 2), (2, 3), (1, 3)])
    surface.register(spark, g, publish(g, 2, "single_vertex"))
    assert spark.sql("select graph_degree(2) as d").first()["d"] == 2
    assert sorted(r["nbr"] for r in spark.sql("select * from graph_neighbours(1)").collect()) == [2, 3]
    assert spark.table("publish_cost").count() == 1 and spark.table("published_mapping").count() == 4
    assert spark.table("published_edges").count() == spark.table("publish_cost").first()["n_e_pub"]


def test_global_rank_is_gapless(spark):
    df = spark.range(1000).select(((F.col("id") * 7919) % 1009).alias("v"))
    got = global_rank(df, [F.col("v")]).orderBy("v").collect()
    assert [r["rank"] for r in got] == list(range(1000))
    assert global_rank(df.limit(0), [F.col("v")]).count() == 0


def test_grouped_content(spark):
    contents = spark.createDataFrame([(i, f"mail to a{i}@b.example") for i in range(11)], "vid long, content string")
    out = payload.publish_grouped(payload.screen(contents, ["content"]), 4).collect()
    assert sorted(len(r["members"]) for r in out) == [4, 7] and sum((r["members"] for r in out), []) != sorted(sum((r["members"] for r in out), []))
    assert all(c == "mail to [mail]" for r in out for c in r["contents"])


def test_random_graph_has_its_size(spark):
    g = graph_of(spark, list(range(30)), [(0, 1)])
    r = baselines.random_graph(g, 200)
    rows = set(map(tuple, r.edges.select("src", "dst").collect()))
    assert len(rows) == 200 and all(a < b for a, b in rows)
    assert baselines.worst_case(100, 4) == {"isomorphic": 200.0, "automorphic": 300}


def test_samples(spark):
    g = graph_of(spark, list(range(20)), [(i, i + 1) for i in range(19)])
    for mode in ("uniform", "snowball"):
        s = build.sample(g, 6, mode)
        assert s.vertices.count() == 6
    assert s.edges.count() == 5  # a snowball on a path is a path


def test_distances_between_distributions(spark):
    a = spark.createDataFrame([(0.0, 1, 0.5), (2.0, 1, 0.5)], "value double, n long, frac double")
    b = spark.createDataFrame([(0.0, 1, 0.5), (1.0, 1, 0.5)], "value double, n long, frac double")
    r = utility.compare(a, b).first()
    assert (r["l1_half"], r["ks"], r["wasserstein"]) == (0.5, 0.5, 0.5)
    assert utility.compare(a, a).first()["ks"] == 0


def test_compound_ids_leave_dummies_out(spark):
    p = publish(graph_of(spark, [1, 2, 3], [(1, 2)]), 2, "single_vertex")
    ids = release.compound(p.vm).collect()
    assert sorted(len(r["cid"]) for r in ids) == [1, 2]
    assert release.emit(p.template, p.vm).count() == p.cost.first()["n_e_pub"]


def test_screening_by_dictionary(spark):
    df = spark.createDataFrame([(1, "Anna met O'Neil, annas and ANNA (a.b@c.example)"), (2, None)], "vid long, content string")
    got = {r["vid"]: r["content"] for r in payload.screen(df, ["content"], dictionary=["Anna", "O'Neil"]).collect()}
    assert got == {1: "[name] met [name], annas and [name] ([mail])", 2: None}
