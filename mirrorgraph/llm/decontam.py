"""Benchmark decontamination by the q-gram lemma.

An item of m bytes that occurs in a text with at most e edits shares m - q + 1 - e * q of its q-grams with the place
where it occurs, all on diagonals that differ by at most e. So shared q-grams are counted in bands of 2e + 1
diagonals that overlap by e, bands with too few go, and the others are verified by banded alignment of the
whole item with the text around the band.

Texts and items are compared in lower case, each kind of ASCII white space as a blank, byte by byte. The benchmark is
read in blocks of at most `BLOCK` bytes, each of which is an index of bounded size that every task holds; all
documents are scanned for each block.

Defined results: null or empty texts and items match nothing; an item shorter than q bytes must occur exactly; repeated
rows match alike; no documents or no items give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import M1, M2, batch_rows, batches_of, lean, stage, windows

Q = 12
EDITS_PERCENT = 5
BLOCK = 4 << 20
TABLE_BITS = 22
MATCHES = "doc_id long, item_id long, start long, end long, edits int"
BLANKS = bytes.maketrans(b"\t\n\x0b\x0c\r", b"     ")
SPACER = b"\x00" * Q


def normal(text: str | None) -> bytes:
    return text.lower().encode("utf-8", "surrogatepass").translate(BLANKS) if text else b""


def grams(data: bytes) -> np.ndarray:
    """A 64-bit key of each q-gram (exact 8-byte words, mixed)."""
    n = len(data) - Q + 1
    if n < 1:
        return np.empty(0, np.uint64)
    return windows(data, 0, n) * M1 ^ windows(data, Q - 8, n) * M2


def budget(size: int) -> int:
    """Edits allowed in an item of this size, such that the lemma asks for at least one shared q-gram."""
    return max(0, min(size * EDITS_PERCENT // 100, (size - Q) // Q))


class Index:
    """The q-grams of one block of items."""

    def __init__(self, items: list[tuple[int, bytes]]):
        self.ids = np.array([i for i, _ in items], np.int64)
        self.texts = [t for _, t in items]
        self.sizes = np.array([len(t) for t in self.texts], np.int64)
        self.budgets = np.array([budget(n) for n in self.sizes], np.int64)
        self.least = self.sizes - Q + 1 - self.budgets * Q
        self.short = [r for r, t in enumerate(self.texts) if len(t) < Q]
        keys = [grams(t) for t in self.texts]
        all_keys = np.concatenate(keys) if keys else np.empty(0, np.uint64)
        item = np.repeat(np.arange(len(keys)), [len(k) for k in keys])
        place = np.concatenate([np.arange(len(k)) for k in keys]) if keys else np.empty(0, np.int64)
        order = np.argsort(all_keys, kind="stable")
        self.item, self.place = item[order].astype(np.int64), place[order].astype(np.int64)
        self.keys, self.first, self.count = np.unique(all_keys[order], return_index=True, return_counts=True)
        self.filter = np.zeros(1 << TABLE_BITS, np.bool_)
        self.filter[(self.keys * M2) >> np.uint64(64 - TABLE_BITS)] = True

    def hits(self, data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Text place, item row and item place of every shared q-gram."""
        key = grams(data)
        at = np.flatnonzero(self.filter[(key * M2) >> np.uint64(64 - TABLE_BITS)])
        key = key[at]
        if not len(at) or not len(self.keys):
            return (np.empty(0, np.int64),) * 3
        k = np.searchsorted(self.keys, key).clip(max=len(self.keys) - 1)
        same = self.keys[k] == key
        at, k = at[same], k[same]
        n = self.count[k]
        post = np.repeat(self.first[k] - np.cumsum(n) + n, n) + np.arange(n.sum())
        return np.repeat(at, n), self.item[post], self.place[post]


def align(item: bytes, text: bytes, width: int, most: int) -> tuple[int, int] | None:
    """Least edits of `item` against a part of `text` that starts on diagonals 0..width and stays within `most` of
    them, and the end of the first best part; None beyond `most`. One vector of diagonals per row of the item."""
    span = width + 2 * most + 1  # diagonals -most .. width + most
    padded = np.zeros(len(item) + span, np.uint8)
    usable = np.frombuffer(text, np.uint8)[: len(padded) - most]
    padded[most : most + len(usable)] = usable
    steps = np.arange(span, dtype=np.int32)
    far = np.int32(1 << 20)
    row = np.where((steps >= most) & (steps - most <= len(text)), 0, far).astype(np.int32)
    for i, c in enumerate(item):
        new = row + (padded[i : i + span] != c)
        new[:-1] = np.minimum(new[:-1], row[1:] + 1)
        ends = i + 1 + steps - most  # text bytes used
        new[(ends < 0) | (ends > len(text))] = far
        row = np.minimum.accumulate(new - steps) + steps
        row[(ends < 0) | (ends > len(text))] = far
        if row.min() > most:
            return None
    at = int(row.argmin())
    return int(row[at]), len(item) + at - most


def banded(item: bytes, text: bytes, low: int, high: int, most: int) -> tuple[int, int, int] | None:
    """(edits, start, end) of the item in text among alignments on diagonals low..high."""
    a, b = max(0, low - most), min(len(text), high + len(item) + most)
    region = text[a:b]
    at = region.find(item)
    if at >= 0:
        return 0, a + at, a + at + len(item)
    if not most or not (found := align(item, region, high - a, most)):
        return None
    edits, end = found
    back = align(item[::-1], region[:end][::-1], 0, most)
    return edits, a + end - (back[1] if back else len(item)), a + end


def _matches(index: Index, docs: list[tuple[int, bytes]]) -> list[tuple[int, int, int, int, int]]:
    """Scans many texts as one, with spacers that no item holds in between."""
    data = SPACER.join(t for _, t in docs)
    sizes = np.array([len(t) for _, t in docs], np.int64)
    starts = np.cumsum(sizes + Q) - (sizes + Q)
    at, item, place = index.hits(data)
    out: dict[tuple[int, int], tuple[int, int, int]] = {}
    if len(at):
        doc = np.searchsorted(starts, at, side="right") - 1
        diagonal = at - starts[doc] - place
        step = index.budgets[item] + 1  # bands of 2 * step diagonals, one every step
        band = (diagonal + (1 << 40)) // step
        rows = np.concatenate([np.stack([doc, item, band]), np.stack([doc, item, band - 1])], axis=1)
        order = np.lexsort(rows[::-1])
        rows = rows[:, order]
        new = np.r_[True, (rows[:, 1:] != rows[:, :-1]).any(axis=0)]
        first = np.flatnonzero(new)
        count = np.diff(np.r_[first, rows.shape[1]])
        kept = first[count >= index.least[rows[1, first]]]
        for d, r, b in rows[:, kept].T:
            low = int(b * (index.budgets[r] + 1) - (1 << 40))
            most = int(index.budgets[r])
            found = banded(index.texts[r], docs[d][1], low, low + 2 * most + 1, most)
            if found and ((d, r) not in out or (found[0], found[1]) < out[d, r][:2]):
                out[d, r] = found
    for r in index.short:
        if index.texts[r]:
            for d, (_, text) in enumerate(docs):
                if (p := text.find(index.texts[r])) >= 0:
                    out[d, r] = (0, p, p + len(index.texts[r]))
    return [(docs[d][0], int(index.ids[r]), s, e, n) for (d, r), (n, s, e) in sorted(out.items())]


def blocks(benchmark: DataFrame, most: int = BLOCK) -> Iterator[list[tuple[int, bytes]]]:
    """The items in blocks of about `most` bytes; one block at a time is in the driver's memory."""
    block, size = [], 0
    for r in benchmark.select("item_id", "text").where("text is not null and item_id is not null").toLocalIterator():
        block.append((r["item_id"], normal(r["text"])))
        size += len(block[-1][1])
        if size >= most:
            yield block
            block, size = [], 0
    if block:
        yield block


def _scan(block: list[tuple[int, bytes]]):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(block)
        for batch in lean(batches):
            for part in batches_of(batch, "text", 2 << 20):
                docs = [(i, normal(x.as_py())) for i, x in zip(part.column(0).to_pylist(), part.column(1), strict=True)]
                rows = list(zip(*_matches(index, docs), strict=True)) or [[]] * 5
                kinds = [*[pa.int64()] * 4, pa.int32()]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, k) for c, k in zip(rows, kinds, strict=True)], names=["doc_id", "item_id", "start", "end", "edits"]
                )

    return scan


def matches(documents: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, start, end (bytes of the lower-cased text), edits: the best place of each item in each document.

    A block's matches are written before the next block is read, so the driver holds two blocks at most."""
    batch_rows(documents.sparkSession, 1000)
    texts = documents.select("doc_id", "text").where("text is not null")
    done, now = [], None
    for block in blocks(benchmark):
        if now is not None:
            done.append(stage(now, "matches"))
        now = texts.mapInArrow(_scan(block), MATCHES)
    if now is None:
        return texts.sparkSession.createDataFrame([], MATCHES)
    return reduce(DataFrame.unionByName, [*done, now])


def _clean(block: list[tuple[int, bytes]], at: int):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(block)
        for batch in lean(batches):
            for part in batches_of(batch, batch.schema.names[at], 2 << 20):
                docs = [(r, normal(x.as_py())) for r, x in enumerate(part.column(at))]
                keep = np.ones(len(docs), bool)
                keep[[m[0] for m in _matches(index, docs)]] = False
                yield part.filter(pa.array(keep))

    return scan


def drop_contaminated(documents: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents that hold no item, with all their columns. Each row is judged where it is scanned, so ids may
    repeat or be missing; between blocks what is left is written."""
    batch_rows(documents.sparkSession, 1000)
    out, at, blocks_done = documents, documents.columns.index("text"), 0
    for block in blocks(benchmark):
        if blocks_done:
            out = stage(out, "clean")
        out = out.mapInArrow(_clean(block, at), documents.schema)
        blocks_done += 1
    return out
