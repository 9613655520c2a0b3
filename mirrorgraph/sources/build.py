"""Graphs from the given tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Graph, canonical_edges, graph


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _pairs(rows: DataFrame, keys: list[str], vid: str) -> DataFrame:
    """Pairs of different vids that share all keys; each vid once per key, so that a key's pairs are formed once."""
    a = rows.select(*keys, F.col(vid).alias("src")).distinct()
    b = a.withColumnRenamed("src", "dst")
    return a.join(b, keys).where("src < dst").select("src", "dst")


def copurchase(spark: SparkSession, sf_dir: str) -> Graph:
    """Customers who ordered the same part in the same week."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.date_trunc("week", "o_orderdate").alias("week"))
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.col("l_partkey").alias("part"))
    bought = orders.join(lines, "o_orderkey")
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("vid"))
    return graph(customers, _pairs(bought, ["part", "week"], "o_custkey"))


def coline(spark: SparkSession, sf_dir: str, least: int = 36) -> Graph:
    """Parts on lines n and n + 1 of one order, both of at least this quantity."""
    lines = table(spark, sf_dir, "lineitem").where(F.col("l_quantity") >= least)
    a = lines.select("l_orderkey", F.col("l_partkey").alias("src"), (F.col("l_linenumber") + 1).alias("line"))
    b = lines.select("l_orderkey", F.col("l_partkey").alias("dst"), F.col("l_linenumber").alias("line"))
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid"))
    return graph(parts, a.join(b, ["l_orderkey", "line"]).select("src", "dst"))


def cosupply(spark: SparkSession, sf_dir: str, least: int = 48) -> Graph:
    """Suppliers of two lines of one order, both of at least this quantity."""
    lines = table(spark, sf_dir, "lineitem").where(F.col("l_quantity") >= least)
    suppliers = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("vid"))
    return graph(suppliers, _pairs(lines, ["l_orderkey"], "l_suppkey"))


def minute_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(release, event_type, minute, user_id): ten releases of three days."""
    events = table(spark, sf_dir, "events").where("user_id is not null and ts is not null")
    days = F.datediff(F.to_date("ts"), F.lit("2024-01-01"))
    return events.select(
        F.least(F.floor(days / 3), F.lit(9)).cast("int").alias("release"), "event_type", F.date_trunc("minute", "ts").alias("minute"), "user_id"
    )


def coevent_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(release, src, dst): users with the same kind of event in the same minute."""
    rows = minute_events(spark, sf_dir).distinct()
    other = rows.withColumnRenamed("user_id", "dst")
    met = rows.join(other, ["release", "event_type", "minute"]).where("user_id < dst")
    return met.select("release", F.col("user_id").alias("src"), "dst").distinct()


def coevent(spark: SparkSession, sf_dir: str, release: int | None = None) -> Graph:
    edges = coevent_edges(spark, sf_dir)
    if release is not None:
        edges = edges.where(F.col("release") == release)
    users = table(spark, sf_dir, "events").select(F.col("user_id").alias("vid"))
    return graph(users, edges.select("src", "dst"))


def threshold_pairs(spark: SparkSession, sf_dir: str, least: int = 2) -> DataFrame:
    """(src, dst, n): users who share at least `least` minutes with one kind of event."""
    rows = minute_events(spark, sf_dir).select("event_type", "minute", "user_id").distinct()
    met = rows.join(rows.withColumnRenamed("user_id", "dst"), ["event_type", "minute"]).where("user_id < dst")
    counted = met.groupBy(F.col("user_id").alias("src"), "dst").agg(F.count(F.lit(1)).alias("n"))
    return counted.where(F.col("n") >= least)


def knn(spark: SparkSession, sf_dir: str, k: int = 3, block: int = 4096) -> Graph:
    """Each vector with its k nearest by cosine, both ways. Queries go in blocks of fixed size against all rows, and
    the k best of each partition are merged, so no pair is shuffled that is not among a partition's best."""
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding").where("embedding is not null")
    found = None
    query: list = []

    def best(ids: np.ndarray, matrix: np.ndarray):
        def scan(batches):
            for batch in batches:
                if not batch.num_rows:
                    continue
                own = np.asarray(batch.column(0))
                rows = np.array(batch.column(1).to_pylist(), float)
                rows /= np.maximum(np.linalg.norm(rows, axis=1, keepdims=True), 1e-300)
                near = matrix @ rows.T
                near[ids[:, None] == own[None, :]] = -np.inf
                top = np.argsort(-near, axis=1, kind="stable")[:, :k]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.repeat(ids, top.shape[1])), pa.array(own[top].ravel()), pa.array(np.take_along_axis(near, top, 1).ravel())],
                    names=["src", "dst", "cosine"],
                )

        return scan

    def flush():
        nonlocal found, query
        ids = np.array([i for i, _ in query], np.int64)
        matrix = np.array([v for _, v in query], float)
        matrix /= np.maximum(np.linalg.norm(matrix, axis=1, keepdims=True), 1e-300)
        part = vectors.mapInArrow(best(ids, matrix), "src long, dst long, cosine double")
        found = part if found is None else found.unionByName(part)
        query = []

    for r in vectors.toLocalIterator():
        query.append((r[0], r[1]))
        if len(query) == block:
            flush()
    if query:
        flush()
    ranked = found.groupBy("src").agg(F.sort_array(F.collect_list(F.struct((-F.col("cosine")).alias("far"), "dst"))).alias("all"))
    near = ranked.select("src", F.explode(F.slice("all", 1, k)).alias("n")).select("src", F.col("n.dst").alias("dst"))
    return graph(vectors.select(F.col("vec_id").alias("vid")), near)


def sample(g: Graph, n: int, mode: str = "uniform", seed: int = 0) -> Graph:
    """n vertices and the edges among them: by least hash, or growing from the vertex of least hash (snowball)."""
    order = [F.md5(F.concat_ws(":", F.lit(seed), "vid")), F.col("vid")]
    if mode == "uniform":
        chosen = g.vertices.orderBy(*order).limit(n)
    else:
        adjacency = g.adjacency()
        chosen = g.vertices.join(g.edges.select(F.col("src").alias("vid")).distinct(), "vid", "left_semi").orderBy(*order).limit(1)
        size = chosen.count()
        while size < n:
            near = adjacency.join(chosen, "vid").select(F.col("nbr").alias("vid")).distinct().join(chosen, "vid", "left_anti")
            more = [r["vid"] for r in near.orderBy(*order).limit(n - size).collect()]  # at most n, the size asked for
            if not more:
                break
            chosen = chosen.unionByName(g.spark.createDataFrame([(v,) for v in more], "vid long"))
            size += len(more)
    return induced(g, chosen)


def induced(g: Graph, chosen: DataFrame) -> Graph:
    """The subgraph on the chosen vertices (vid)."""
    edges = g.edges.join(chosen.select(F.col("vid").alias("src")), "src", "left_semi")
    edges = edges.join(chosen.select(F.col("vid").alias("dst")), "dst", "left_semi").select("src", "dst")
    return Graph(chosen.select("vid"), edges)


GRAPHS = {"copurchase": copurchase, "coline": coline, "cosupply": cosupply, "coevent": coevent, "knn": knn}

__all__ = ["GRAPHS", "canonical_edges", "coevent_edges", "induced", "sample", "table", "threshold_pairs"]
