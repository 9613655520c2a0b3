"""Edge lists as text: a reader by Spark's text source, a writer, and a Python data source of the name `edgelist`."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..model import canonical_edges


def read(spark: SparkSession, path: str) -> DataFrame:
    """(src, dst) from lines of two numbers with blanks, tabs or commas between; lines that begin with # are comments."""
    lines = spark.read.text(path).where(~F.trim("value").startswith("#") & (F.trim("value") != ""))
    parts = F.split(F.trim("value"), r"[\s,]+")
    return canonical_edges(lines.select(F.get(parts, 0).cast("long").alias("src"), F.get(parts, 1).cast("long").alias("dst")))


def write(edges: DataFrame, path: str, mode: str = "overwrite") -> None:
    edges.select(F.concat_ws("\t", "src", "dst").alias("value")).write.mode(mode).text(path)


class EdgeListSource(DataSource):
    """spark.read.format("edgelist").option("pairs", "1-2 2-3").load(): edges written in an option, for fixtures."""

    @classmethod
    def name(cls) -> str:
        return "edgelist"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.pairs = [tuple(map(int, p.split("-"))) for p in options.get("pairs", "").split()]
        self.parts = max(1, int(options.get("parts", "1")))

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        for a, b in self.pairs[partition.value :: self.parts]:
            yield min(a, b), max(a, b)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeListSource)
