"""Tables of the engine: graphs, mappings and their schemas; staging between iterations."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Vertex mapping in long form: one row per cell. origin: pattern, completed, filler, single or pad.
VM = T.StructType(
    [
        T.StructField("row", T.LongType()),
        T.StructField("col", T.IntegerType()),
        T.StructField("vid", T.LongType()),
        T.StructField("is_dummy", T.BooleanType()),
        T.StructField("origin", T.StringType()),
    ]
)


@dataclass
class Graph:
    """A simple undirected graph: vertices(vid), edges(src, dst) with src < dst, distinct, no loops."""

    vertices: DataFrame
    edges: DataFrame

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    def adjacency(self) -> DataFrame:
        """(vid, nbr): both directions of each edge."""
        return self.edges.select(F.col("src").alias("vid"), F.col("dst").alias("nbr")).unionByName(
            self.edges.select(F.col("dst").alias("vid"), F.col("src").alias("nbr"))
        )

    def degrees(self) -> DataFrame:
        """(vid, degree) of every vertex; isolated ones have 0."""
        counted = self.adjacency().groupBy("vid").count().withColumnRenamed("count", "degree")
        return self.vertices.join(counted, "vid", "left").select("vid", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


@dataclass
class Published:
    """What publish() returns."""

    vm: DataFrame
    template: DataFrame
    cost: DataFrame
    counters: dict = field(default_factory=dict)


def canonical_edges(pairs: DataFrame, a: str = "src", b: str = "dst") -> DataFrame:
    """Distinct undirected pairs without loops or nulls."""
    return pairs.where(F.col(a) != F.col(b)).select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")).distinct()


def graph(vertices: DataFrame, pairs: DataFrame) -> Graph:
    return Graph(vertices.select("vid").where("vid is not null").distinct(), canonical_edges(pairs))


def graph_of(spark: SparkSession, vertices: list[int], edges: list[tuple[int, int]]) -> Graph:
    """A small graph from Python values, for fixtures."""
    v = spark.createDataFrame([(i,) for i in vertices], "vid long")
    return graph(v, spark.createDataFrame(edges, "src long, dst long"))


def pad(vertices: DataFrame, k: int) -> DataFrame:
    """(vid, is_dummy): with up to k - 1 dummies, of negative ids, so that k divides the count."""
    n = vertices.count()
    missing = -n % k
    real = vertices.select("vid", F.lit(False).alias("is_dummy"))
    if not missing:
        return real
    dummies = vertices.sparkSession.range(-missing, 0).select(F.col("id").alias("vid"), F.lit(True).alias("is_dummy"))
    return real.unionByName(dummies)


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a folder of our own on one machine, and an error on a cluster."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isEmpty():
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="mirrorgraph-"))
            current = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = current.get()
    return found.rstrip("/")


def stage(df: DataFrame, tag: str = "stage") -> DataFrame:
    """Writes df to the shared folder and returns the written table, which cuts its lineage."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
