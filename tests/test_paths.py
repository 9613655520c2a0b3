"""Path lengths of sampled pairs: as a search from every source finds them, with one row a vertex and level."""

import random

from pyspark.sql import functions as F

from mirrorgraph.model import graph_of
from mirrorgraph.operators import attack, utility


def test_pair_distances_equal_a_search_from_every_source(spark, monkeypatch):
    rng = random.Random(1)
    edges = sorted({tuple(sorted(rng.sample(range(base, base + 60), 2))) for base in (0, 100) for _ in range(75)})
    g = graph_of(spark, [*range(60), *range(100, 160)], edges)
    pairs = spark.createDataFrame([(rng.choice([0, 100]) + rng.randrange(60), rng.choice([0, 100]) + rng.randrange(60)) for _ in range(150)] + [(3, 3)], "a long, b long").distinct().cache()
    far = attack.distances(g.edges, pairs.select(F.col("a").alias("vid")).distinct())
    want = pairs.join(far.select(F.col("source").alias("a"), F.col("vid").alias("b"), "dist"), ["a", "b"])
    levels, keep = [], attack.stage

    def noted(df, tag="stage"):
        out = keep(df, tag)
        if tag == "bfs":
            levels.append(out.count())
        return out

    monkeypatch.setattr(attack, "stage", noted)
    for most in (None, 2):
        limit = F.lit(True) if most is None else F.col("dist") <= most
        got = attack.pair_distances(g, pairs, most)
        assert sorted(map(tuple, got.select("a", "b", "dist").collect())) == sorted(map(tuple, want.where(limit).select("a", "b", "dist").collect()))
    assert levels and max(levels) <= 120  # a row a vertex, not one a pair of source and vertex
    assert sum(r["n"] for r in utility.path_lengths(g, 30).collect()) == 30
