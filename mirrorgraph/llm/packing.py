"""Sequence packing as a cutting-stock problem.

Texts are tokenized once; a document is cut at multiples of `CAPACITY` and leaves one shorter tail. The histogram of
piece lengths (at most CAPACITY numbers, whatever the corpus) goes to the driver, where column generation solves the
linear program over patterns: a revised simplex prices new patterns by an unbounded knapsack over exact fills. A
pattern costs its padded length: CAPACITY, or its fill where that is a power of two. Patterns are rounded down and the
program is solved anew for what is left; the pieces of each length, ranked by document, take the patterns' slots.

Ranks come from salted groups and the prefix sums of their sizes, so a length that a third of all documents share is
ranked in many tasks.

Defined results: null text is empty (one piece, the end id alone); no documents give no rows; repeated rows are packed
as documents of their own; the special token's string in a text becomes its id, as the tokenizer has it by default.
"""

from __future__ import annotations

import base64
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import batch_rows, batches_of, lean, partitions, stage

CAPACITY = 1024
END = 0
SPECIAL = "<|endoftext|>"
PRICINGS = 24  # of one program; the later ones gain little, and what is left is solved anew
PIECES = "doc_id long, start long, length int, ids_crc32 long, doc_tokens long"


class Tokens:
    """The byte-level BPE vocabulary; texts that hold the special token's string go to the reference library."""

    def __init__(self, ranks_path: str | None = None, model_path: str | None = None):
        from mirrorgraph import _tokenizer_assets as public
        import tiktoken

        self.model_path = model_path or public.path("byte_bpe_50k.json")
        with open(ranks_path or public.path("byte_bpe_50k.tiktoken"), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.fast = tiktoken.Encoding("byte_bpe", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.reference = None

    def ids(self, text: str | None) -> np.ndarray:
        if not text:
            found = []
        elif SPECIAL in text:
            if self.reference is None:
                from tokenizers import Tokenizer

                self.reference = Tokenizer.from_file(self.model_path)
            found = self.reference.encode(text, add_special_tokens=False).ids
        else:
            found = self.fast.encode_ordinary(text)
        out = np.full(len(found) + 1, END, "<u4")
        out[:-1] = found
        return out


def pieces(documents: DataFrame, capacity: int = CAPACITY, ranks_path: str | None = None, model_path: str | None = None) -> DataFrame:
    """Every document's pieces: full ones, then the tail."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = Tokens(ranks_path, model_path)
        for batch in lean(batches):
            for part in batches_of(batch, "text"):
                out: list[list] = [[], [], [], [], []]
                for doc_id, x in zip(part.column(0).to_pylist(), part.column(1), strict=True):
                    ids = tokens.ids(x.as_py())
                    for at in range(0, len(ids), capacity):
                        piece = ids[at : at + capacity]
                        for column, v in zip(out, (doc_id, at, len(piece), zlib.crc32(piece.tobytes()), len(ids)), strict=True):
                            column.append(v)
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, k) for c, k in zip(out, kinds, strict=True)],
                    names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"],
                )

    return documents.select("doc_id", "text").mapInArrow(cut, PIECES)


def padded(fill: int, capacity: int = CAPACITY) -> int:
    return fill if fill & (fill - 1) == 0 else capacity


def best_fills(lengths: np.ndarray, values: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Unbounded knapsack over exact fills: the best value of each fill, and the item that ends it."""
    best, last = np.full(capacity + 1, -np.inf), np.full(capacity + 1, -1)
    best[0] = 0
    use = values > 1e-9
    sizes, worth = lengths[use], values[use]
    upto = np.searchsorted(sizes, np.arange(capacity + 1), side="right")
    index = np.flatnonzero(use)
    for f in range(1, capacity + 1):
        if k := upto[f]:
            tried = best[f - sizes[:k]] + worth[:k]
            j = tried.argmax()
            best[f], last[f] = tried[j], index[j]
    return best, last


def best_fit(lengths: np.ndarray, counts: np.ndarray, capacity: int = CAPACITY) -> Counter:
    """Best-fit decreasing over a histogram: pattern ((index, items), ...) -> bins. Equal bins move together."""
    free: dict[int, Counter] = {}
    for i in np.argsort(-lengths, kind="stable"):
        size, left = int(lengths[i]), int(counts[i])
        while left:
            room = min((f for f in free if f >= size), default=None)
            if room is None:
                each = min(left, capacity // size)
                bins, pattern, room = left // each, (), capacity
            else:
                pattern, most = free[room].popitem()
                each = min(left, room // size)
                bins = min(most, left // each)
                if most > bins:
                    free[room][pattern] = most - bins
                elif not free[room]:
                    del free[room]
            free.setdefault(room - each * size, Counter())[(*pattern, (int(i), each))] += bins
            left -= bins * each
    out: Counter = Counter()
    for patterns in free.values():
        out.update(patterns)
    return out


def _rows(patterns: list[tuple[Counter, float]], m: int) -> tuple[np.ndarray, np.ndarray]:
    columns = np.zeros((len(patterns), m))
    for r, (pattern, _) in enumerate(patterns):
        columns[r, list(pattern)] = list(pattern.values())
    return columns, np.array([p for _, p in patterns])


def _pattern(last: np.ndarray, lengths: np.ndarray, fill: int) -> Counter:
    out: Counter = Counter()
    while fill:
        out[int(last[fill])] += 1
        fill -= int(lengths[last[fill]])
    return out


def solve(lengths: np.ndarray, counts: np.ndarray, capacity: int = CAPACITY, most: int = PRICINGS) -> list[tuple[Counter, float]]:
    """The linear program by column generation: (pattern by index, times used).

    Its first columns are those of a best-fit packing. Whenever no known column improves it, the knapsack prices all
    patterns, first at the duals that charge each piece its length, then at those between the best duals so far and the program's. Duals
    scaled down by the dearest pattern's share are feasible, and so bound every packing from below. The program ends
    when it is within one sequence of that bound, when no pattern prices out, or after `most` pricings."""
    m = len(lengths)
    if not m:
        return []
    need = counts * (1 + 1e-7 * np.arange(1, m + 1) / m)  # ties between rows end in different places
    basis = [Counter({i: max(1, int(capacity // lengths[i]))}) for i in range(m)]
    price_of = np.array([padded(f, capacity) if f else capacity for f in range(capacity + 1)], float)
    cost = np.array([price_of[int(lengths[i] * b[i])] for i, b in enumerate(basis)])
    diagonal = np.array([b[i] for i, b in enumerate(basis)], float)
    inverse, x = np.diag(1 / diagonal), need / diagonal
    pool = [(Counter(dict(p)), price_of[int(sum(lengths[i] * n for i, n in p))]) for p in best_fit(lengths, counts.astype(np.int64), capacity)]
    columns, prices = _rows(pool, m)
    bound, centre, pricings, pivots = 0.0, lengths.astype(float), 0, 0
    while True:
        duals = cost @ inverse
        reduced = prices - columns @ duals
        if not len(pool) or reduced.min() > -1e-7 * capacity:
            value, fresh = float(cost @ x), []
            for y in (centre if not pricings else (centre + duals) / 2, duals):
                best, last = best_fills(lengths, y, capacity)
                pricings += 1
                dearest = max(1.0, float((best[1:] / price_of[1:]).max()))
                if float(y @ need) / dearest > bound:
                    bound, centre = float(y @ need) / dearest, y / dearest
                for f in np.argsort(price_of - best)[:32]:
                    if f and np.isfinite(best[f]):
                        pattern = _pattern(last, lengths, int(f))
                        if price_of[f] - sum(duals[i] * n for i, n in pattern.items()) < -1e-7 * capacity:
                            fresh.append((pattern, price_of[f]))
                if fresh or value - bound < capacity:
                    break
            if not fresh or value - bound < capacity or pricings >= most:
                break
            pool = (pool + fresh)[-4096:]  # what goes can be priced again
            columns, prices = _rows(pool, m)
            continue
        enter = int(reduced.argmin())
        step = inverse @ columns[enter]
        up = step > 1e-9
        if not up.any():
            break
        ratios = np.full(m, np.inf)
        ratios[up] = x[up] / step[up]
        leave = int(ratios.argmin())
        theta = max(ratios[leave], 0.0)
        x -= theta * step
        x[leave] = theta
        row = inverse[leave] / step[leave]
        others = np.flatnonzero(np.abs(step) > 1e-12)
        others = others[others != leave]
        inverse[others] -= np.outer(step[others], row)
        inverse[leave] = row
        basis[leave], cost[leave] = pool[enter]
        pivots += 1
        if pivots % 500 == 0:  # rounding errors go
            inverse = np.linalg.inv(_rows([(b, 0.0) for b in basis], m)[0].T)
            x = np.maximum(inverse @ need, 0.0)
    return [(p, v) for p, v in zip(basis, x, strict=True) if v > 1e-9]


def _length(lengths: np.ndarray, patterns: Counter, capacity: int) -> int:
    return sum(padded(int(sum(lengths[i] * n for i, n in p)), capacity) * k for p, k in patterns.items())


def rounded(lengths: np.ndarray, counts: np.ndarray, capacity: int = CAPACITY) -> list[tuple[dict[int, int], int]]:
    """Whole patterns {length: items} and how often each is used; they hold every item exactly once.

    The program's patterns are rounded down and the program is solved anew for what is left, until rounding places
    nothing; the last pieces are placed best-fit. The result is never longer than a best-fit packing, which is taken
    in the rare case that it is shorter."""
    left, out = counts.astype(np.int64).copy(), Counter()
    while True:
        here, placed = np.flatnonzero(left), 0
        for pattern, times in sorted(solve(lengths[here], left[here].astype(float), capacity), key=lambda p: -p[1]):
            pattern = {int(here[i]): n for i, n in pattern.items()}
            whole = min([int(times + 1e-4), *(int(left[i]) // n for i, n in pattern.items())])
            if whole > 0:
                placed += whole
                out[tuple(sorted(pattern.items()))] += whole
                for i, n in pattern.items():
                    left[i] -= n * whole
        if not placed:
            break
    for pattern, times in best_fit(lengths, left, capacity).items():
        out[tuple(sorted(pattern))] += times
    plain: Counter = Counter()
    for pattern, times in best_fit(lengths, counts, capacity).items():
        plain[tuple(sorted(pattern))] += times
    if _length(lengths, plain, capacity) < _length(lengths, out, capacity):
        out = plain
    return [({int(lengths[i]): n for i, n in p}, k) for p, k in sorted(out.items())]


def slots(patterns: list[tuple[dict[int, int], int]]) -> dict[int, tuple[np.ndarray, ...]]:
    """length -> (first slot of each pattern, items in it, first sequence, offset there), for lookups by rank."""
    out: dict[int, list] = {}
    sequence = 0
    for pattern, times in patterns:
        offset = 0
        for size, n in sorted(pattern.items(), reverse=True):
            out.setdefault(size, []).append((n * times, n, sequence, offset))
            offset += size * n
        sequence += times
    table = {}
    for size, rows in out.items():
        total, n, first, offset = map(np.array, zip(*rows, strict=True))
        table[size] = (np.cumsum(total) - total, n, first, offset)
    return table


def ranked(cut: DataFrame) -> DataFrame:
    """cut with `rank`, gapless from 0 in each length."""
    salt = F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(partitions(cut.sparkSession)))
    salted = cut.withColumn("salt", salt)
    sizes = salted.groupBy("length", "salt").count()
    before = F.sum("count").over(Window.partitionBy("length").orderBy("salt")) - F.col("count")
    within = F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "start", "ids_crc32"))
    return (
        salted.withColumn("within", within)
        .join(sizes.select("length", "salt", before.alias("before")), ["length", "salt"])
        .withColumn("rank", F.col("before") + F.col("within") - 1)
        .drop("salt", "within", "before")
    )


def pack(documents: DataFrame, capacity: int = CAPACITY, ranks_path: str | None = None, model_path: str | None = None) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset; one row per piece."""
    batch_rows(documents.sparkSession, 1000)
    cut = stage(pieces(documents, capacity, ranks_path, model_path), "pieces")
    histogram = sorted((r["length"], r["count"]) for r in cut.groupBy("length").count().collect())  # at most `capacity` rows
    tails = [(a, n) for a, n in histogram if a < capacity]
    patterns = rounded(np.array([a for a, _ in tails], np.int64), np.array([n for _, n in tails], np.int64), capacity)
    patterns += [({a: 1}, n) for a, n in histogram if a == capacity]
    table = slots(patterns)

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in lean(batches):
            size, rank = (np.asarray(batch.column(batch.schema.get_field_index(c))) for c in ("length", "rank"))
            sequence, offset = np.zeros(len(size), np.int64), np.zeros(len(size), np.int64)
            for a in np.unique(size):
                at = np.flatnonzero(size == a)
                start, n, first, place = table[int(a)]
                p = np.searchsorted(start, rank[at], side="right") - 1
                slot = rank[at] - start[p]
                sequence[at] = first[p] + slot // n[p]
                offset[at] = place[p] + slot % n[p] * a
            keep = [batch.column(batch.schema.get_field_index(c)) for c in ("doc_id", "start", "length", "ids_crc32", "doc_tokens")]
            keep[2] = keep[2].cast(pa.int64())
            yield pa.RecordBatch.from_arrays(
                [*keep, pa.array(sequence), pa.array(offset)],
                names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"],
            )

    out = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return ranked(cut).mapInArrow(assign, out)
