"""Shared plumbing: table access, staged tables in the shared folder, word and hash kernels."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

M1 = np.uint64(0xBF58476D1CE4E5B9)
M2 = np.uint64(0x94D049BB133111EB)
MASK64 = (1 << 64) - 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir; where it is unset, one of our own on a single machine,
    and an error on a cluster."""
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


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def stage(df: DataFrame, tag: str) -> DataFrame:
    """Writes df to the shared folder and returns the written table: lineage ends there and survives lost executors."""
    path = fresh_path(df.sparkSession, tag)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._staged_path = path
    return out


def unstage(*dfs: DataFrame) -> None:
    """Deletes staged tables that no later plan reads."""
    for df in dfs:
        path = getattr(df, "_staged_path", None)
        if path:
            spark = df.sparkSession
            jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
            jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


BROADCAST_ROWS = 1_000_000


def join_keys(df: DataFrame, keys: DataFrame, on, how: str) -> DataFrame:
    """df joined with a staged table of keys, which is counted first: up to BROADCAST_ROWS short rows go to every
    executor and df stays where it is; more are joined by a shuffle."""
    return df.join(F.broadcast(keys) if keys.count() <= BROADCAST_ROWS else keys, on, how)


def row_key(prefix: str = "__key") -> list[Column]:
    """Tells rows apart by doc_id, text hash and length; null-safe, for joins back to rows. Columns <prefix>_id, _text, _length."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return [
        F.coalesce(F.col("doc_id"), F.lit(-(1 << 63))).alias(f"{prefix}_id"),
        F.xxhash64(text, F.col("text").isNull()).alias(f"{prefix}_text"),
        F.length(text).alias(f"{prefix}_length"),
    ]


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit mixer (xor-shift and multiply), elementwise."""
    x = x ^ (x >> np.uint64(30))
    x = x * M1
    x = x ^ (x >> np.uint64(27))
    x = x * M2
    return x ^ (x >> np.uint64(31))


OWN_ROWS = "mirrorgraph.batchRows"


def batch_rows(spark: SparkSession, rows: int) -> None:
    """Rows in a batch that goes to Python, unless the user set a number: whole texts can be long, and batches are held
    on both sides. A run-time setting; results don't depend on it."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    given = spark.conf.getAll
    if name not in given or OWN_ROWS in given:
        spark.conf.set(OWN_ROWS, str(rows))
        spark.conf.set(name, str(rows))


def lean(batches):
    """The batches of a scan; when they end, the worker gives memory back that it would keep for its next task."""
    yield from batches
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def windows(data: bytes, at: int, n: int) -> np.ndarray:
    """The 8-byte words (little-endian) that start at each of n bytes from `at`; by residues, so all reads are plain."""
    out = np.empty(n, np.uint64)
    for k in range(min(8, n)):
        out[k::8] = np.frombuffer(data, "<u8", (n - k + 7) // 8, at + k)
    return out


class WordHashes(dict):
    """word bytes -> 64-bit hash; refilled when it passes its bound, so that memory stays bounded."""

    LIMIT = 150_000

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.LIMIT:
            self.clear()
        self[word] = value = xxhash.xxh3_64_intdigest(word)
        return value

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), dtype=np.uint64, count=len(words))


def batches_of(batch: pa.RecordBatch, column: str, most: int = 16 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose text column holds about `most` bytes; a single longer text comes alone."""
    if batch.num_rows == 0:
        return
    col = batch.column(batch.schema.get_field_index(column))
    sizes = np.asarray(pc.fill_null(pc.binary_length(col), 0), dtype=np.int64)
    block = (np.cumsum(sizes) - 1).clip(0) // most
    cuts = np.flatnonzero(np.diff(block)) + 1
    for a, b in zip([0, *cuts], [*cuts, batch.num_rows], strict=True):
        yield batch.slice(int(a), int(b - a))
