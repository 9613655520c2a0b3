"""Stupid-backoff language-model scores: n-gram count tables, partitioned by hash and joined to the texts' n-grams.

A word scores count(n-gram) / count(n-gram without it) for the longest n-gram, up to the model's order, that ends at the
word in its text and occurs `least` times or more in the corpus, times `BACKOFF` for each longer one that its place allows;
without any it scores count(word) / words. The registered query is of order three and uses every n-gram that occurs. A
document's score is the mean natural logarithm over its words (split at ASCII white space).

Three relations, each row of which packs many n-grams, as one row per n-gram would take several times the space:
exploded n-grams (bucket, block of texts, sorted keys, counts within the block), so a frequent n-gram is one entry a block
however often it occurs; the count table (bucket, keys, counts), a bucket being a range of hashes; and their join by bucket (block,
bucket, counts in the corpus), which is summed per document. A bucket's table is made of the rows that are joined to
it, so both are done where the rows meet, and n-grams are shuffled once. A block sends nothing to a bucket that it has no n-gram for, so
there are never more rows than distinct n-grams of blocks. Keys are `BITS` bits of a hash, packed as differences of
neighbours.

Defined results: null, empty and blank texts have no words and a null score; repeated rows all count and get equal
scores; other columns are not read; no documents give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordHashes, batch_rows, batches_of, lean, mix, partitions, stage

BACKOFF = 0.4
ORDER, LEAST = 3, 1
BLOCK = 6 << 20  # bytes of text in a block
BUCKET = 10 << 20  # bytes of text for each bucket of the count table
BITS = 52  # of a key; a share of (distinct n-grams) / 2**BITS meets another's, so larger corpora want more, up to 60
PLACES = -(-BITS // 8)
A, B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
ROWS = "route long, block long, bucket int, body binary"


def grams(texts: list[bytes], hashes: WordHashes, order: int = ORDER) -> tuple[np.ndarray, list[np.ndarray]]:
    """Words per text, and the keys of all n-grams for n from 1 to the order, 4 at most (an n-gram stands at the
    index of its last word; where its text has too few words before, the key is 0, which no n-gram has)."""
    each = [hashes.of(t.split()) for t in texts]
    sizes = np.fromiter(map(len, each), np.int64, len(each))
    w = np.concatenate(each) if each else np.empty(0, np.uint64)
    at = np.arange(len(w)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    raw, keys = w, [_key(w, 1)]
    for n in range(2, order + 1):
        raw = np.concatenate([np.zeros(min(1, len(w)), np.uint64), mix(raw[:-1] * A + w[1:] * B)])
        keys.append(np.where(at >= n - 1, _key(raw, n), np.uint64(0)))
    return sizes, keys


def _key(hashed: np.ndarray, n: int) -> np.ndarray:
    return np.maximum(mix(hashed + A * np.uint64(n)) >> np.uint64(64 - BITS), np.uint64(1))


def distinct(keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct keys, their counts, and where each n-gram stands among them, shorter ones first."""
    every, back, counts = np.unique(np.concatenate(keys), return_inverse=True, return_counts=True)
    return every, counts, back


def _bounds(buckets: int) -> np.ndarray:
    return np.array([(i << BITS) // buckets for i in range(buckets)], np.uint64)


def packed(squeeze, keys: np.ndarray, low: np.uint64, counts: np.ndarray) -> bytes:
    """Sorted keys from `low` as differences, and counts, each by byte places."""
    steps = np.diff(keys, prepend=low).astype("<u8").view(np.uint8).reshape(-1, 8)[:, : PLACES]
    c = counts.astype("<u4").view(np.uint8).reshape(-1, 4)
    return squeeze.compress(np.concatenate([steps.T.ravel(), c.T.ravel()]).tobytes())


def unpacked(unpack, body: bytes, low: np.uint64) -> tuple[np.ndarray, np.ndarray]:
    places = np.frombuffer(unpack.decompress(body), np.uint8).reshape(PLACES + 4, -1)
    steps = np.zeros((places.shape[1], 8), np.uint8)
    steps[:, : PLACES] = places[: PLACES].T
    keys = np.cumsum(steps.view("<u8").ravel(), dtype=np.uint64) + low
    return keys, np.ascontiguousarray(places[PLACES :].T).view("<u4").ravel()


def _explode(buckets: int, order: int):
    """Texts to rows of exploded n-grams; the texts travel along, past the buckets."""

    def explode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze, hashes, bounds = zstandard.ZstdCompressor(level=1), WordHashes(), _bounds(buckets)
        whole = zstandard.ZstdCompressor(level=9)
        block = TaskContext.get().partitionId() << 32
        for batch in lean(batches):
            for part in batches_of(batch, "text", BLOCK):
                texts = [(x.as_py() or "").encode("utf-8", "surrogatepass") for x in part.column(1)]
                keys, counts, _ = distinct(grams(texts, hashes, order)[1])
                edges = np.r_[np.searchsorted(keys, bounds), len(keys)]
                rows = []
                for b in np.flatnonzero(np.diff(edges)).tolist():
                    here = slice(edges[b], edges[b + 1])
                    rows.append((b, block, b, packed(squeeze, keys[here], bounds[b], counts[here])))
                ids = np.array([(1 << 62) if i is None else i for i in part.column(0).to_pylist()], "<i8").tobytes()
                sizes = np.fromiter(map(len, texts), "<i8", len(texts)).tobytes()
                body = whole.compress(sizes + b"".join(texts))
                rows.append(((1 << 40) + block, block, -1, len(ids).to_bytes(8, "little") + ids + body))
                block += 1
                yield _rows(rows)

    return explode


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.binary()]
    columns = list(zip(*rows, strict=True)) or [[]] * 4
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["route", "block", "bucket", "body"])


def _count_and_join(buckets: int):
    """Rows come sorted by route. Each bucket's count table, joined to the rows it is made of; texts pass."""

    def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze, unpack, bounds = zstandard.ZstdCompressor(level=1), zstandard.ZstdDecompressor(), _bounds(buckets)
        held: list[tuple[int, bytes]] = []
        bucket = None

        def joined() -> pa.RecordBatch:
            rows = [unpacked(unpack, body, bounds[bucket]) for _, body in held]
            table, back = np.unique(np.concatenate([k for k, _ in rows]), return_inverse=True)
            counts = np.bincount(back, np.concatenate([c for _, c in rows]), len(table)).astype("<u8")
            out, at = [], 0
            for (block, _), (k, _) in zip(held, rows, strict=True):
                mine = counts[back[at : at + len(k)]]
                at += len(k)
                out.append((block, block, bucket, squeeze.compress(mine.view(np.uint8).reshape(-1, 8).T.tobytes())))
            return _rows(out)

        for batch in lean(batches):
            for block, b, body in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3), strict=True):
                if b < 0:
                    yield _rows([(block, block, -1, body.as_py())])
                    continue
                if b != bucket and held:
                    yield joined()
                    held = []
                bucket = b
                held.append((block, body.as_py()))
        if held:
            yield joined()

    return met


SCORED = "doc_id long, n_words long, log_sum double, n_backoff long, n_single long"


def _score(order: int, least: int):
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by block, then bucket, the texts (-1) first."""
        hashes, unpack = WordHashes(), zstandard.ZstdDecompressor()
        text, got, block = None, [], None

        def scores() -> pa.RecordBatch:
            size = int.from_bytes(text[:8], "little")
            ids = np.frombuffer(text, "<i8", size // 8, 8)
            body = unpack.decompress(text[8 + size :])
            ends = size + np.cumsum(np.frombuffer(body, "<i8", size // 8))
            texts = [body[a:b] for a, b in zip([size, *ends[:-1]], ends, strict=True)]
            sizes, grown = grams(texts, hashes, order)
            _, _, back = distinct(grown)
            answers = [np.ascontiguousarray(np.frombuffer(unpack.decompress(g), np.uint8).reshape(8, -1).T).view("<u8").ravel() for g in got]
            counts = np.concatenate([*answers, np.empty(0, "<u8")])
            each = np.split(counts.astype(np.float64)[back], order)
            value, own, rarest = np.log(each[0]), np.ones(len(grown[0]), bool), each[0]
            for keys, shorter, c in zip(grown[1:], each, each[1:], strict=False):
                seen = (c >= least) & (keys != 0)
                before = np.r_[1.0, shorter[:-1]] if len(c) else c
                value = np.where(seen, np.log(np.maximum(c, 1) / before), value + np.where(keys != 0, np.log(BACKOFF), 0.0))
                own &= ~seen
                rarest = np.where(keys != 0, c, rarest)
            owner = np.repeat(np.arange(len(sizes)), sizes)
            sums = np.bincount(owner, value, len(sizes))
            backed = np.bincount(owner, own, len(sizes)).astype(np.int64)
            single = np.bincount(owner, rarest == 1, len(sizes)).astype(np.int64)
            doc = pa.array([None if i == 1 << 62 else int(i) for i in ids], pa.int64())
            return pa.RecordBatch.from_arrays([doc, pa.array(sizes), pa.array(sums), pa.array(backed), pa.array(single)], names=["doc_id", "n_words", "log_sum", "n_backoff", "n_single"])

        for batch in lean(batches):
            for b, bucket, body in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3), strict=True):
                if b != block and text is not None:
                    yield scores()
                    text, got = None, []
                block = b
                if bucket < 0:
                    text = body.as_py()
                else:
                    got.append(body.as_py())
        if text is not None:
            yield scores()

    return score


def score_documents(documents: DataFrame, order: int = ORDER, least: int = LEAST) -> DataFrame:
    """doc_id, n_words, n_backoff (words scored by their own count), n_single (words whose longest n-gram occurs once in
    the corpus), score (null without words)."""
    spark = documents.sparkSession
    batch_rows(spark, 10000)
    size = documents.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = partitions(spark)
    buckets = int(max(n, -(-size // BUCKET)))
    exploded = documents.select("doc_id", "text").mapInArrow(_explode(buckets, order), ROWS)
    joined = exploded.repartition(n, "route").sortWithinPartitions("route").mapInArrow(_count_and_join(buckets), ROWS)
    met = joined.repartition(n, "block").sortWithinPartitions("block", "bucket").mapInArrow(_score(order, least), SCORED)
    per = stage(met, "scores")
    words = per.agg(F.sum("n_words")).first()[0] or 1
    mean = (F.col("log_sum") - F.col("n_backoff") * F.log(F.lit(float(words)))) / F.col("n_words")
    return per.select("doc_id", "n_words", "n_backoff", "n_single", F.when(F.col("n_words") > 0, mean).alias("score"))
