"""Streams of events: windowed counts with watermarks, and publications release by release."""

from __future__ import annotations

from collections.abc import Callable
from datetime import date

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Graph, canonical_edges

FIRST_DAY = date(2024, 1, 1).toordinal()
EVENTS = "event_id long, user_id long, ts timestamp_ntz, event_type string, value double, props string"


def events(spark: SparkSession, path: str, names: str = "*.parquet", files_per_trigger: int = 4) -> DataFrame:
    """The event files of a folder as a stream with a proper event time."""
    reader = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", names)
    stream = reader.parquet(path)
    return stream.withColumn("at", F.col("ts").cast("timestamp"))


def daily_counts(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """(day, event_type, n) per day; events later than the watermark are dropped."""
    counted = stream.withWatermark("at", late).groupBy(F.window("at", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.col("window.start").alias("day"), "event_type", "n")


def retained_ids(stream: DataFrame) -> DataFrame:
    """(vid, first_release, n_releases) by a state of one record per id: the baseline that forgets no id, as a stream of
    (release, vid). Compound ids need no such state."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def keep(key, parts, state: GroupState):
        first, seen = state.get if state.exists else (None, 0)
        for part in parts:
            low = int(part["release"].min())
            first, seen = (low if first is None else min(first, low)), seen + len(part)
        state.update((first, seen))
        yield pd.DataFrame({"vid": [key[0]], "first_release": [first], "n_releases": [seen]})

    out = "vid long, first_release int, n_releases long"
    return stream.groupBy("vid").applyInPandasWithState(keep, out, "first int, seen long", "update", GroupStateTimeout.NoTimeout)


def run(df: DataFrame, name: str, checkpoint: str, mode: str = "complete") -> DataFrame:
    """Runs a stream over what there is, into a table of files beside the checkpoint, and returns that."""
    path, spark = f"{checkpoint}-out", df.sparkSession
    write = "overwrite" if mode == "complete" else "append"
    out = df.writeStream.foreachBatch(lambda batch, _: batch.write.mode(write).parquet(path)).queryName(name).outputMode(mode)
    query = out.option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(df.schema).parquet(path)


def publish_releases(
    spark: SparkSession, path: str, checkpoint: str, publish: Callable[[int, Graph], None], days: int = 3, names: str = "*.parquet"
) -> None:
    """Publishes the graph of each closed window of so many days: users with one kind of event in one minute. publish
    is called with the number of the release and its graph, once per window, as the watermark passes it."""
    stream = events(spark, path, names)
    pairs = stream.withWatermark("at", "0 seconds").groupBy(F.window("at", f"{days} days", startTime=f"{(FIRST_DAY - date(1970, 1, 1).toordinal()) % days} days"), "event_type", F.date_trunc("minute", "at").alias("minute"))
    minutes = pairs.agg(F.collect_set("user_id").alias("users"))

    def each(batch: DataFrame, number: int) -> None:
        batch = batch.select("window.start", "users")
        for r in batch.select("start").distinct().orderBy("start").collect():  # as many as windows close in one batch
            own = batch.where(F.col("start") == r["start"])
            a = own.select(F.explode("users").alias("src"), "users")
            met = a.select("src", F.explode("users").alias("dst")).where("src < dst")
            vertices = own.select(F.explode("users").alias("vid")).distinct()
            release = (r["start"].toordinal() - FIRST_DAY) // days
            publish(release, Graph(vertices, canonical_edges(met)))

    query = minutes.writeStream.foreachBatch(each).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
