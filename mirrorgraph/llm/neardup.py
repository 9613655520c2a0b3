"""MinHash near-duplicate groups: one-permutation hashing, optimal densification, banded buckets, star candidates.

A document's set holds its distinct five-word shingles (lower-cased A-Z; words end at ASCII white space). Documents
of equal sets collapse into one class before any banding, so copies never meet in a bucket. Each class gets one
permutation sketch of `BINS` bins; an empty bin borrows from the filled bin that comes first in that bin's own random
order, which is what probing bins at random until one is filled amounts to. Bands of `ROWS` bins make buckets. In
each bucket one class is the centre and the others are compared with it, on their full sets. The centre is the class
that meets most others in its buckets, which in a group of edited copies is their original. In buckets that still hold
several components after that, the classes outside the main one are centres in turn, 1023 of a bucket at first, 1024 times as many each round,
compared only with classes of other components, until all have been; their turns are given once, so links found on the way
make no class miss its own. A pair is taken up in the first bucket it shares.
What two sets have in common, no more than the shingles of either that any other class of such buckets has as well,
must be 3/7 of their sizes' sum; nor have they more in common than either has but for what falls on bits that are not
set in a bitmap of the other. So texts that merely share a passage, and edited copies too far from their original,
are compared with no one, and pairs do not grow with the square of a group. These tests are exact: no pair that is
similar enough fails them.

At a similarity of 0.75 a pair shares no bucket with probability (1 - 0.75**4)**32, 5 in a million.

Defined results: null, empty and blank texts have no set, link with nothing and are kept; short texts are one shingle;
ties take the smallest doc_id; repeated rows are copies of each other.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WordHashes, batch_rows, batches_of, join_keys, lean, mix, row_key, stage, unstage

WIDTH = 5
BINS, ROWS = 128, 4
PERCENT = 75
BITS, FOLD = 4096, 1024
CENTRES = 1024  # times as many centres of a bucket in each round
SETS = "digest binary, items array<long>, n int, bits array<long>, fold array<long>"
ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD], dtype=np.uint64)
#: Row i: the order in which bin i looks for a filled bin.
PROBES = np.argsort(np.argsort(np.random.default_rng(20240611).random((BINS, BINS)), axis=1), axis=1)


def shingles(text: bytes, hashes: WordHashes) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of a text in UTF-8."""
    words = text.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    w = hashes.of(words)
    n = len(w) - WIDTH + 1
    if n < 1:
        return mix((w * ODD[: len(w)]).sum(keepdims=True) + np.uint64(len(w)))
    h = w[:n] * ODD[0]
    for k in range(1, WIDTH):
        h += w[k : k + n] * ODD[k]
    return np.unique(mix(h))


def bands(sorted_set: np.ndarray) -> np.ndarray:
    """Bucket keys of a non-empty set."""
    x = np.sort(mix(sorted_set ^ ODD[2]))
    bins, first = np.unique(((x >> np.uint64(32)) * np.uint64(BINS) >> np.uint64(32)).astype(np.int64), return_index=True)
    sketch = np.zeros(BINS, np.uint64)
    sketch[bins] = x[first]
    if len(bins) < BINS:
        empty = np.setdiff1d(np.arange(BINS), bins, assume_unique=True)
        sketch[empty] = sketch[bins[PROBES[np.ix_(empty, bins)].argmin(axis=1)]]
    rows = sketch.reshape(-1, ROWS)
    key = np.arange(len(rows), dtype=np.uint64) * ODD[4]
    for k in range(ROWS):
        key = mix(key + rows[:, k] * ODD[k])
    return key


KEY = ["__key_id", "__key_text", "__key_length"]
KEYS = "__key_id long, __key_text long, __key_length int"
SKETCH = f"doc_id long, {KEYS}, n int, digest binary, bands array<long>"


def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    hashes = WordHashes()
    for batch in lean(batches):
        n, digest, keys = [], [], []
        for x in batch.column(4):
            s = shingles((x.as_py() or "").encode("utf-8", "surrogatepass"), hashes)
            n.append(len(s))
            digest.append(xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None)
            keys.append(bands(s).view(np.int64) if len(s) else None)
        yield pa.RecordBatch.from_arrays(
            [*batch.columns[:4], pa.array(n, pa.int32()), pa.array(digest, pa.binary()), pa.array(keys, pa.list_(pa.int64()))],
            names=["doc_id", *KEY, "n", "digest", "bands"],
        )


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts in compressed form, for the shuffle."""
    squeeze = zstandard.ZstdCompressor(level=1)
    for batch in lean(batches):
        packed = [squeeze.compress((x.as_py() or "").encode("utf-8", "surrogatepass")) for x in batch.column(3)]
        yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(packed, pa.binary())], names=[*KEY, "packed"])


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    hashes, unpack = WordHashes(), zstandard.ZstdDecompressor()
    for batch in lean(batches):
        for part in batches_of(batch, "packed", 2 << 20):
            out: list[list] = [[], [], [], [], []]
            for digest, x in zip(part.column(0).to_pylist(), part.column(1), strict=True):
                s = shingles(unpack.decompress(x.as_py()), hashes)
                if xxhash.xxh3_128_digest(s.tobytes()) == digest:  # else another text under the same doc_id
                    flags = np.zeros(BITS, np.uint8)
                    flags[(s >> np.uint64(40)).astype(np.int64) % BITS] = 1
                    fold = flags.reshape(-1, FOLD).max(axis=0)
                    row = (digest, s.view(np.int64), len(s), np.packbits(flags).view(np.int64), np.packbits(fold).view(np.int64))
                    for column, v in zip(out, row, strict=True):
                        column.append(v)
            long = pa.list_(pa.int64())
            kinds = (pa.binary(), long, pa.int32(), long, long)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=["digest", "items", "n", "bits", "fold"])


def sketches(documents: DataFrame) -> DataFrame:
    return documents.select("doc_id", *row_key(), "text").mapInArrow(_sketch, SKETCH)


def possible(bits_a: str, n_a: str, bits_b: str, n_b: str) -> Column:
    """Whether two sets may be similar enough: what one has on bits that the other lacks, they have not in common."""

    def most(x: str, y: str, n: str) -> Column:
        alone = F.zip_with(x, y, lambda p, q: F.bit_count(p.bitwiseAND(F.bitwise_not(q))))
        return F.col(n) - F.aggregate(alone, F.lit(0), lambda s, c: s + c)

    return 7 * F.least(most(bits_a, bits_b, n_a), most(bits_b, bits_a, n_b)) >= 3 * (F.col(n_a) + F.col(n_b))


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs (a, b) of classes whose full sets are similar enough; bitmaps first, so that few sets travel."""
    bits = lambda x: sets.select(F.col("digest").alias(x), F.col("bits").alias(f"bits_{x}"), F.col("n").alias(f"n_{x}"))
    likely = pairs.select("a", "b").join(bits("b"), "b").join(bits("a"), "a").where(possible("bits_a", "n_a", "bits_b", "n_b")).select("a", "b")
    left = sets.select(F.col("digest").alias("a"), F.col("items").alias("items_a"))
    right = sets.select(F.col("digest").alias("b"), F.col("items").alias("items_b"))
    both = F.size(F.array_intersect("items_a", "items_b")).cast("long")
    union = F.size("items_a") + F.size("items_b") - both
    return likely.join(right, "b").join(left, "a").where(100 * both >= PERCENT * union).select("a", "b")


def components(edges: DataFrame, tag: str = "components") -> DataFrame:
    """(node, root) for every node of `edges` (a, b), root the least node; alternating large and small stars.

    Each round halves at least the depth; state is a written table, of at most as many rows as there are nodes and
    edges, and only two numbers a round reach the driver.
    """
    now = stage(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), tag)
    before = None
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = stage(large, tag)
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        met = large.join(least, "u")
        small = met.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        after = stage(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), tag)
        mark = after.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        unstage(now, large)
        now = after
        if mark == before:
            # The caller writes this anew; `now` is left to it.
            return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(
                now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
            )
        before = mark


def _compatible(n: str, m: str):
    return F.least(n, m) * 100 >= F.greatest(n, m) * PERCENT


def class_links(classes: DataFrame, documents: DataFrame) -> DataFrame:
    """(node, root) of the linked classes. classes: digest, n, first_id, bands; and first_text, first_length, which
    with first_id tell the row whose text stands for the class, where rows may share an id."""
    # Short-lived buckets: singletons go before anything else is carried along.
    exploded = classes.select("digest", "n", F.explode("bands").alias("bucket"))
    shared = exploded.groupBy("bucket").count().where("count > 1")
    members = stage(exploded.join(shared, "bucket").select("bucket", "digest", "n", "count"), "buckets")
    crossed = stage(members.groupBy("digest").agg(F.first("n").alias("n"), F.sum("count").alias("weight")), "weights")
    centres = (
        members.join(crossed.select("digest", "weight"), "digest")
        .groupBy("bucket")
        .agg(F.max(F.struct("weight", "digest", "n")).alias("c"))
        .select("bucket", F.col("c.digest").alias("a"), F.col("c.n").alias("n_a"))
    )
    pairs = (
        members.join(centres, "bucket")
        .where((F.col("digest") != F.col("a")) & _compatible("n", "n_a"))
        .select(F.greatest("a", "digest").alias("a"), F.least("a", "digest").alias("b"))
        .distinct()
    )
    first = [F.coalesce("first_id", F.lit(-(1 << 63))).alias(KEY[0])]
    if "first_text" in classes.columns:
        first += [F.col("first_text").alias(KEY[1]), F.col("first_length").alias(KEY[2])]
    needed = classes.join(crossed.select("digest"), "digest", "left_semi").select("digest", *first)
    packed = documents.select(*row_key(), "text").mapInArrow(_pack, f"{KEYS}, packed binary")
    texts = packed.join(needed, KEY[: len(first)]).select("digest", "packed")
    sets = stage(texts.mapInArrow(_sets, SETS).dropDuplicates(["digest"]), "sets")
    tried = [stage(pairs, "pairs")]
    links = stage(verified(tried[0], sets), "links")
    labels, lo = stage(components(links), "labels"), 1
    unstage(links)
    ranked = stage(_torn(members, crossed, labels, sets), "ranked")
    unstage(members, crossed)
    while True:
        most, hi = ranked.agg(F.max("rank")).first()[0] or 0, CENTRES * lo - 1
        if most == 0:
            break
        centres = ranked.where(F.col("rank").between(lo, hi)).select("bucket", *(F.col(c).alias(f"{c}_a") for c in ("digest", "n", "shared", "root", "rank", "earlier", "fold")))
        once = (F.col("rank") == 0) | (F.col("rank") > F.col("rank_a"))
        enough = 7 * F.least("shared", "shared_a") >= 3 * (F.col("n") + F.col("n_a"))
        fresh = (
            ranked.join(centres, "bucket")
            .where(once & (F.col("root") != F.col("root_a")) & enough & _compatible("n", "n_a") & possible("fold", "n", "fold_a", "n_a") & ~F.arrays_overlap("earlier", "earlier_a"))
            .select(F.greatest("digest_a", "digest").alias("a"), F.least("digest_a", "digest").alias("b"))
            .join(reduce(DataFrame.unionByName, tried), ["a", "b"], "left_anti")
        )
        tried.append(stage(fresh, "pairs"))
        found = stage(verified(tried[-1], sets), "links")
        linked = not found.isEmpty()
        if linked:
            known = labels.select(F.col("node").alias("a"), F.col("root").alias("b"))
            before, labels = labels, stage(components(known.unionByName(found)), "labels")
            unstage(before)
        unstage(found)
        if most <= hi:
            break
        if linked:
            before, ranked = ranked, stage(_still_torn(ranked, labels), "ranked")
            unstage(before)
        lo = hi + 1
    unstage(ranked, sets, *tried)
    return labels


def _apart(members: DataFrame) -> DataFrame:
    """Those in buckets that hold more than one root, with the least size in the bucket."""
    torn = members.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.min("n").alias("low_n")).where("lo <> hi")
    return members.join(torn.select("bucket", "low_n"), "bucket")


def _torn(members: DataFrame, weights: DataFrame, labels: DataFrame, sets: DataFrame) -> DataFrame:
    """bucket, earlier, digest, n, shared, root, fold, rank: the classes in buckets that hold several components. rank: 0 in
    the bucket's main component, else the turn as a centre; shared: shingles that another such class has as well;
    earlier: the class's buckets of lower key, so that a pair is taken up once."""
    rooted = members.join(labels.withColumnRenamed("node", "digest"), "digest", "left").select(
        "bucket", "digest", "n", F.coalesce("root", "digest").alias("root")
    )
    own = _apart(rooted).groupBy("digest", "n", "root").agg(F.sort_array(F.collect_list("bucket")).alias("own"), F.min("low_n").alias("low_n"))
    own = stage(own.join(weights.select("digest", "weight"), "digest"), "torn")
    items = sets.join(own.select("digest"), "digest", "left_semi").select(F.xxhash64("digest").alias("h"), F.explode("items").alias("item"))
    alone = items.groupBy("item").agg(F.count(F.lit(1)).alias("c"), F.max("h").alias("h")).where("c = 1").groupBy("h").agg(F.count(F.lit(1)).alias("alone"))
    known = own.withColumn("h", F.xxhash64("digest")).join(alone, "h", "left").drop("h").join(sets.select("digest", "fold"), "digest")
    known = known.withColumn("shared", F.col("n") - F.coalesce("alone", F.lit(0)))
    # Else no set of its buckets can be similar enough: not the smallest there, nor one of 3/4 of its size.
    known = known.where((7 * F.col("shared") >= 3 * (F.col("n") + F.col("low_n"))) & (100 * F.col("shared") >= PERCENT * F.col("n")))
    each = known.select("digest", "n", "shared", "root", "weight", "own", "fold", F.posexplode("own").alias("at", "bucket"))
    pairs = _apart(stage(each.select("bucket", "digest", "n", "shared", "root", "weight", "fold", F.slice("own", F.lit(1), F.col("at")).alias("earlier")), "torn")).drop("low_n")
    sizes = labels.groupBy("root").agg(F.count(F.lit(1)).alias("size"))
    sized = pairs.join(sizes, "root", "left").withColumn("size", F.coalesce("size", F.lit(1)))
    main = sized.groupBy("bucket").agg(F.max(F.struct("size", "root")).alias("m")).select("bucket", F.col("m.root").alias("main"))
    placed = sized.join(main, "bucket").withColumn("apart", F.col("root") != F.col("main"))
    by_rank = Window.partitionBy("bucket").orderBy(F.desc("apart"), F.desc("weight"), "digest")
    rank = F.when(F.col("apart"), F.row_number().over(by_rank)).otherwise(0)
    return placed.withColumn("rank", rank).select("bucket", "earlier", "digest", "n", "shared", "root", "fold", "rank")


def _still_torn(ranked: DataFrame, labels: DataFrame) -> DataFrame:
    """`ranked` with the roots of today, in the buckets that still hold several; ranks stay, so each class keeps its turn."""
    rooted = ranked.withColumnRenamed("root", "was").join(labels.withColumnRenamed("node", "digest"), "digest", "left")
    return _apart(rooted.withColumn("root", F.coalesce("root", "was"))).select(ranked.columns)


def _grouped(documents: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The sketched rows, and for each class: digest, least_id, and the row that stays of its group: the one of least
    doc_id, a missing one last, then of least text hash and length."""
    batch_rows(documents.sparkSession, 1000)
    sketched = stage(sketches(documents), "sketches")
    order = F.struct(F.col("doc_id").isNull().alias("missing"), *KEY)
    classes = stage(
        sketched.where("digest is not null")
        .groupBy("digest")
        .agg(F.min("doc_id").alias("first_id"), F.min(order).alias("first"), F.first("n").alias("n"), F.first("bands").alias("bands"))
        .withColumns({"first_text": F.col(f"first.{KEY[1]}"), "first_length": F.col(f"first.{KEY[2]}")}),
        "classes",
    )
    labels = class_links(classes, documents)
    rooted = classes.select("digest", "first_id", "first").join(labels.withColumnRenamed("node", "digest"), "digest", "left")
    rooted = rooted.select("digest", "first_id", "first", F.coalesce("root", "digest").alias("root"))
    least = rooted.groupBy("root").agg(F.min("first_id").alias("least_id"), F.min("first").alias("stays"))
    return sketched, rooted.join(least, "root").select("digest", "least_id", "stays")


def near_duplicates(documents: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept; one row per row of documents."""
    sketched, groups = _grouped(documents)
    return (
        sketched.select("doc_id", "n", "digest")
        .join(groups.select("digest", "least_id"), "digest", "left")
        .select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.coalesce("least_id", "doc_id").alias("component_id"))
        .withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))
    )


def keep_one(documents: DataFrame) -> DataFrame:
    """One row of each group, with all its columns. Rows are told apart by doc_id, text hash and length, so ids may
    repeat or be missing; of rows that are equal in all three, one stays. Texts without words all stay."""
    sketched, groups = _grouped(documents)
    judged = sketched.where("digest is not null").select("digest", *KEY).join(groups.select("digest", "stays"), "digest")
    stays = F.lit(True)
    for k in KEY:
        stays = stays & (F.col(k) == F.col(f"stays.{k}"))
    counted = stage(judged.groupBy(*KEY).agg(F.first(stays).alias("stays"), F.count(F.lit(1)).alias("n")).where("not stays or n > 1"), "judged")
    gone, again = counted.where("not stays").select(*KEY), counted.where("stays").select(*KEY)
    keyed = documents.select(*(F.col(f"`{c}`") for c in documents.columns), *row_key())
    rest = join_keys(keyed, gone, KEY, "left_anti")
    if again.isEmpty():
        return rest.select(documents.columns)
    once = join_keys(rest, again, KEY, "left_anti")
    return once.unionByName(join_keys(rest, again, KEY, "left_semi").dropDuplicates(KEY)).select(documents.columns)
