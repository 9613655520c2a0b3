"""Removal of repeated substrings through a transform that grows by one column a round.

Every byte covered by a `LENGTH`-byte string that also starts earlier goes. Building one transform over whole texts
would take as many rounds as the longest text has bytes, each over the whole collection; here the collection is cut
first, in a way that loses no match, and the transform is built for the cuts. Each window of LENGTH bytes has an anchor, the
least of the hashed q-grams in it, and equal windows have equal anchors at equal places. The windows that share an
anchor make a fragment of under 2 * LENGTH bytes. Fragments line up at their anchors, so equal windows stand in equal
columns, and the collection's order (its positional Burrows-Wheeler transform) and common prefixes need only be kept for one column at a
time: each round inserts one symbol of every fragment, from the right, re-sorts stably by it, and takes each common prefix from the
least one in between. Runs with common prefixes of LENGTH are the repeats; the first stays.

Steps: (1) each batch of texts states its distinct fragments once, as hashes, with their anchors; a fragment that an
earlier text has whole goes whole. (2) Where an anchor has several different fragments, texts send their bytes; a first
transform per batch removes what repeats inside it. (3) Fragments meet by anchor, sorted, in chunks of bounded size,
for the second transform. (4) Removed spans meet their texts. So copies cost a hash a fragment, and bytes travel only
where repeats begin and end.

Defined results: null text is empty; texts shorter than LENGTH lose nothing; rows equal in doc_id and text count
as one document and get the same result; rows that share only the doc_id are ordered by a hash of their texts; null doc_ids
come first; no documents give no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import M1, M2, batch_rows, batches_of, lean, mix, partitions, windows

LENGTH = 100
Q = 20
WINDOW = LENGTH - Q + 1
PLACE_BITS = 22
CHUNK = 1 << PLACE_BITS
CHUNK_FRAGMENTS = 20_000
PART = 12 << 20  # bytes of text whose fragments are stated together
M3 = np.uint64(0x9E3779B97F4A7C15)
FIRST = -(1 << 63)


def gram_keys(data: bytes) -> np.ndarray:
    n = len(data) - Q + 1
    return mix(windows(data, 0, n) * M1 + windows(data, 6, n) * M2 + windows(data, Q - 8, n) * M3)


def anchors(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with one anchor: anchor place, anchor key, first and last window start."""
    out = []
    for at in range(0, max(len(data) - LENGTH + 1, 0), CHUNK - LENGTH):
        part = data[at : at + CHUNK - 1]  # its last windows end with it; the next chunk starts at the next window
        if len(part) < LENGTH:
            break
        key = gram_keys(part)
        low = (key >> np.uint64(PLACE_BITS) << np.uint64(PLACE_BITS)) | np.arange(len(key), dtype=np.uint64)
        size = 1
        while 2 * size <= WINDOW:
            low = np.minimum(low[:-size], low[size:])
            size *= 2
        if size < WINDOW:
            low = np.minimum(low[: len(low) - (WINDOW - size)], low[WINDOW - size :])
        low = low[: CHUNK - LENGTH]
        place = (low & np.uint64(CHUNK - 1)).astype(np.int64)
        first = np.flatnonzero(np.r_[True, place[1:] != place[:-1]])
        last = np.r_[first[1:], len(place)] - 1
        out.append((place[first] + at, key[place[first]], first + at, last + at))
    if not out:
        return (np.empty(0, np.int64), np.empty(0, np.uint64), *(np.empty(0, np.int64),) * 2)
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def repeats(fragments: list[bytes], left: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """repeated[f, d]: the window of fragment f that starts d bytes before its anchor also occurs in a fragment of lower rank.

    fragments: bytes around an anchor, `left` of them before it. Fragments of equal rank are one and the same."""
    n, width = len(fragments), WINDOW - 1 + LENGTH
    symbols = np.zeros((width, n), np.uint16)  # 0: no byte here
    sizes = np.fromiter(map(len, fragments), np.int64, n)
    flat = np.frombuffer(b"".join(fragments), np.uint8)
    owner = np.repeat(np.arange(n), sizes)
    column = np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + np.repeat(WINDOW - 1 - left, sizes)
    symbols[column, owner] = flat.astype(np.uint16) + 1
    found = np.zeros((n, WINDOW), np.bool_)
    order, common = np.arange(n), np.zeros(n + 1, np.int32)
    pairs = np.empty(2 * (n - 1), np.int64) if n > 1 else None
    if n < 2:
        return found
    for x in range(width - 1, -1, -1):
        s = symbols[x, order]
        by = np.argsort(s, kind="stable")
        pairs[::2], pairs[1::2] = by[:-1] + 1, by[1:] + 1
        s = s[by]
        least = np.minimum.reduceat(common, pairs)[::2] + 1
        common[1:n] = np.where((s[1:] == s[:-1]) & (s[1:] > 0), least, 0)
        order = order[by]
        if x < WINDOW:
            joined = common[1:n] >= LENGTH
            if joined.any():
                starts = np.flatnonzero(np.r_[True, ~joined])
                ranks = rank[order]
                lowest = np.repeat(np.minimum.reduceat(ranks, starts), np.diff(np.r_[starts, n]))
                found[order[ranks > lowest], WINDOW - 1 - x] = True
    return found


def _ranks(doc: np.ndarray, uid: np.ndarray, place: np.ndarray) -> np.ndarray:
    order = np.lexsort((place, uid, doc))
    new = np.r_[False, (np.diff(doc[order]) != 0) | (np.diff(uid[order]) != 0) | (np.diff(place[order]) != 0)] if len(order) else np.empty(0, bool)
    rank = np.empty(len(order), np.int64)
    rank[order] = np.cumsum(new)
    return rank


def _uid(text: bytes) -> int:
    return xxhash.xxh3_64_intdigest(text) - (1 << 63)


def _bytes(x) -> bytes:
    return (x.as_py() or "").encode("utf-8", "surrogatepass")


ASKS = "route long, content long, doc long, uid long, at long"
FOUND = "doc long, uid long, at long"


def _at(first: np.ndarray, gone: np.ndarray | int, left: np.ndarray, more: np.ndarray) -> np.ndarray:
    """A fragment's first window, whether it goes whole, bytes before its anchor, windows after the first."""
    return first << 17 | gone << 16 | left << 8 | more


def _ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each fragment of a batch once, by anchor key and content; what repeats one inside the batch is known to go
    (route: the text's hash, content: null)."""
    names = ["route", "content", "doc", "uid", "at"]

    def parts() -> Iterator[tuple[list, list[bytes]]]:
        ids, texts, size = [], [], 0
        for batch in lean(batches):
            for i, x in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids.append(i)
                texts.append(_bytes(x))
                size += len(texts[-1])
                if size >= PART:
                    yield ids, texts
                    ids, texts, size = [], [], 0
        if ids:
            yield ids, texts

    for ids, texts in parts():
        docs = np.array([FIRST if i is None else i for i in ids], np.int64)
        uids = np.array([_uid(t) for t in texts], np.int64)
        runs = [anchors(t) for t in texts]
        place, key, first, last = (np.concatenate([r[i] for r in runs]) for i in range(4))
        owner = np.repeat(np.arange(len(runs)), [len(r[0]) for r in runs])
        content = np.fromiter(
            (xxhash.xxh3_64_intdigest(texts[o][a:b]) for o, a, b in zip(owner.tolist(), first.tolist(), (last + LENGTH).tolist(), strict=True)), np.uint64, len(owner)
        )
        rank = _ranks(docs[owner], uids[owner], first)
        order = np.lexsort((rank, content))
        new = np.r_[True, content[order][1:] != content[order][:-1]] if len(order) else np.empty(0, bool)
        lowest = np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))
        repeat = np.empty(len(order), bool)
        repeat[order] = rank[order] > rank[order][lowest]  # equal ranks are one document twice
        route = np.where(repeat, uids[owner], key.view(np.int64))
        at = _at(first, repeat.astype(np.int64), place - first, last - first)
        yield pa.RecordBatch.from_arrays(
            [pa.array(route), pa.array(content.view(np.int64), mask=repeat), pa.array(docs[owner]), pa.array(uids[owner]), pa.array(at)], names=names
        )


def _answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by route, content, doc, uid, at. Of a content all but the first go; the first is asked for if
    its anchor has several contents. Only the last row and one pending first are kept between batches."""
    names = ["doc", "uid", "at"]
    last: tuple[int, int, int, int, int] | None = None  # route, content, and doc, uid, first window of the content's first row
    pending: tuple[int, int, int] | None = None

    def rows(doc, uid, at) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(uid, pa.int64()), pa.array(at, pa.int64())], names=names)

    for batch in lean(batches):
        known = batch.filter(batch.column(1).is_null())
        if known.num_rows:
            yield rows(known.column(2), known.column(3), np.asarray(known.column(4)))
        asked = batch.filter(batch.column(1).is_valid())
        if not asked.num_rows:
            continue
        route, content, doc, uid, at = (np.asarray(asked.column(i)) for i in range(5))
        before = np.array([0 if last is None else last[0]]), np.array([0 if last is None else last[1]])
        r, c = np.r_[before[0], route], np.r_[before[1], content]
        new_key = r[1:] != r[:-1]
        new = new_key | (c[1:] != c[:-1])
        if last is None:
            new_key[0] = new[0] = True
        head = np.maximum.accumulate(np.where(new, np.arange(len(new)), -1))
        hd = np.where(head >= 0, doc[head], 0 if last is None else last[2])
        hu = np.where(head >= 0, uid[head], 0 if last is None else last[3])
        hf = np.where(head >= 0, at[head] >> 17, 0 if last is None else last[4])
        same = (doc == hd) & (uid == hu) & (at >> 17 == hf)  # one document twice
        gone = ~new & ~same
        firsts = np.flatnonzero(new)
        want = np.zeros(len(new), bool)
        if len(firsts):
            opens = new_key[firsts]
            want[firsts] = ~opens | np.r_[~opens[1:], False]
            if pending is not None and not opens[0]:
                yield rows([pending[0]], [pending[1]], [pending[2]])
            f = firsts[-1]
            pending = (int(doc[f]), int(uid[f]), int(at[f])) if opens[-1] else None
        take = gone | want
        if take.any():
            yield rows(doc[take], uid[take], np.where(gone[take], at[take] | 1 << 16, at[take]))
        last = (int(route[-1]), int(content[-1]), int(hd[-1]), int(hu[-1]), int(hf[-1]))


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """doc, uid, text in compressed form, for the shuffle."""
    squeeze = zstandard.ZstdCompressor(level=1)
    for batch in lean(batches):
        for part in batches_of(batch, "text"):
            texts = [_bytes(x) for x in part.column(1)]
            yield pa.RecordBatch.from_arrays(
                [pa.array([FIRST if i is None else i for i in part.column(0).to_pylist()], pa.int64()), pa.array([_uid(t) for t in texts], pa.int64()), pa.array([squeeze.compress(t) for t in texts], pa.binary())],
                names=["doc", "uid", "packed"],
            )


#: kind 0: a text that is done (at: its bytes, body: its result); 2: removed spans; 3: a fragment.
MOVED = "route long, kind int, doc long, uid long, at long, body binary"


class _Fragments:
    """Gathers fragments for one transform."""

    def __init__(self):
        self.key, self.doc, self.uid, self.place, self.left, self.body = [], [], [], [], [], []

    def __len__(self) -> int:
        return len(self.body)

    def transform(self) -> tuple[list[tuple[int, int, bytes]], list[int], np.ndarray]:
        """Removed spans by document, and the fragments (with their kept windows' mask) that have windows left."""
        doc, uid, place = (np.array(x, np.int64) for x in (self.doc, self.uid, self.place))
        left = np.array(self.left, np.int64)
        rank = _ranks(doc, uid, place)
        found = repeats(self.body, left, rank)
        last = left + LENGTH - np.fromiter(map(len, self.body), np.int64, len(self.body))  # least distance before the anchor
        d = np.arange(WINDOW)
        open_ = (d <= left[:, None]) & (d >= last[:, None]) & ~found
        f, back = np.nonzero(found)
        spans = []
        if len(f):
            start = place[f] - back
            order = np.lexsort((start, uid[f], doc[f]))
            f, start = f[order], start[order]
            new = np.r_[True, (doc[f][1:] != doc[f][:-1]) | (uid[f][1:] != uid[f][:-1])]
            heads = np.flatnonzero(new)
            for a, b in zip(heads, np.r_[heads[1:], len(f)], strict=True):
                spans.append((int(doc[f[a]]), int(uid[f[a]]), _merged(start[a:b], start[a:b] + LENGTH)))
        return spans, list(np.flatnonzero(open_.any(axis=1))), open_


def _merged(start: np.ndarray, end: np.ndarray) -> bytes:
    """Spans sorted by start, united where they overlap or touch, as pairs of 64-bit numbers."""
    reach = np.maximum.accumulate(end)
    cut = np.flatnonzero(np.r_[True, start[1:] > reach[:-1]])
    return np.stack([start[cut], reach[np.r_[cut[1:], len(start)] - 1]], axis=1).astype("<i8").tobytes()


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [[]] * 6
    kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["route", "kind", "doc", "uid", "at", "body"])


def _emit(gathered: _Fragments) -> list[tuple]:
    """The first transform of a batch: its spans, and what is left of its fragments, trimmed to their open windows."""
    spans, left, open_ = gathered.transform()
    rows = [(uid, 2, doc, uid, 0, body) for doc, uid, body in spans]
    for f in left:
        d = np.flatnonzero(open_[f])
        far, near = int(d[-1]), int(d[0])
        a = gathered.left[f] - far
        body = gathered.body[f][a : gathered.left[f] - near + LENGTH]
        rows.append((gathered.key[f], 3, gathered.doc[f], gathered.uid[f], gathered.place[f] << 8 | far, body))
    return rows


def _cut(with_text: bool):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        gathered = _Fragments()
        for batch in lean(batches):
            out = []
            for doc, uid, packed, found in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                text = unpack.decompress(packed)
                at = np.sort(np.array(found or [], np.int64))
                gone = (at >> 16 & 1).astype(bool)
                start, more, left = at >> 17, at & 255, at >> 8 & 255
                spans = _merged(start[gone], start[gone] + more[gone] + LENGTH) if gone.any() else b""
                wanted = np.flatnonzero(~gone)
                if not len(wanted):
                    out.append((uid, 0, doc, uid, len(text), _result(text, spans, with_text)))
                    continue
                if spans:
                    out.append((uid, 2, doc, uid, 0, spans))
                place = (start + left)[wanted]
                key = gram_keys(b"".join(text[p : p + Q] for p in place.tolist()))[::Q].view(np.int64).tolist()
                for i, p, k in zip(wanted.tolist(), place.tolist(), key, strict=True):
                    a = int(start[i])
                    gathered.key.append(k)
                    gathered.doc.append(doc)
                    gathered.uid.append(uid)
                    gathered.place.append(p)
                    gathered.left.append(int(left[i]))
                    gathered.body.append(text[a : a + int(more[i]) + LENGTH])
                if len(gathered) >= CHUNK_FRAGMENTS:
                    out += _emit(gathered)
                    gathered = _Fragments()
                if len(out) > 20_000:
                    yield _rows(out)
                    out = []
            yield _rows(out)
        if len(gathered):
            yield _rows(_emit(gathered))

    return cut


def _result(text: bytes, spans: bytes, with_text: bool) -> bytes:
    """n_removed, n_spans, SHA-256 and, if asked for, the bytes of what remains."""
    removed, n = 0, 0
    if spans:
        cuts = np.frombuffer(spans, "<i8").reshape(-1, 2)
        cuts = cuts[np.argsort(cuts[:, 0], kind="stable")]
        cuts = np.frombuffer(_merged(cuts[:, 0], cuts[:, 1]), "<i8").reshape(-1, 2)
        removed, n = int((cuts[:, 1] - cuts[:, 0]).sum()), len(cuts)
        edges = [0, *cuts.ravel().tolist(), len(text)]
        text = b"".join(text[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True))
    return removed.to_bytes(8, "little") + n.to_bytes(8, "little") + hashlib.sha256(text).digest() + (text if with_text else b"")


def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by route. Fragments of one key are transformed together; a key with more of them than a chunk
    holds goes chunk by chunk, with the fragments that have open windows staying for the next."""
    gathered, last = _Fragments(), None

    def done(keep: bool) -> list[tuple]:
        nonlocal gathered
        spans, left, _ = gathered.transform()
        kept = _Fragments()
        if keep:
            for name in ("key", "doc", "uid", "place", "left", "body"):
                values = getattr(gathered, name)
                setattr(kept, name, [values[f] for f in left if gathered.key[f] == last])
        gathered = kept
        return [(uid, 2, doc, uid, 0, body) for doc, uid, body in spans]

    bound = CHUNK_FRAGMENTS
    for batch in lean(batches):
        route, kind, doc, uid, at, body = (c.to_pylist() for c in batch.columns)
        out = []
        for i in range(batch.num_rows):
            if kind[i] != 3:
                out.append((uid[i], kind[i], doc[i], uid[i], at[i], body[i]))
                continue
            if len(gathered) >= bound and route[i] != last:
                out += done(False)
                bound = CHUNK_FRAGMENTS
            elif len(gathered) >= 4 * bound:
                out += done(True)
                bound = max(CHUNK_FRAGMENTS, len(gathered))
            last = route[i]
            gathered.key.append(route[i])
            gathered.doc.append(doc[i])
            gathered.uid.append(uid[i])
            gathered.place.append(at[i] >> 8)
            gathered.left.append(at[i] & 255)
            gathered.body.append(body[i])
        if out:
            yield _rows(out)
    if len(gathered):
        yield _rows(done(False))


KEPT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"


def _finish(with_text: bool):
    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for batch in lean(batches):
            out = []
            for doc, packed, size, result, spans in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if result is None:
                    text = unpack.decompress(packed)
                    size, result = len(text), _result(text, b"".join(spans or []), with_text)
                removed, n = (int.from_bytes(result[i : i + 8], "little") for i in (0, 8))
                out.append((None if doc == FIRST else doc, size, removed, n, result[16:48].hex(), result[48:] if with_text else None))
            columns = list(zip(*out, strict=True)) or [[]] * 6
            kinds = [*[pa.int64()] * 4, pa.string(), pa.binary()]
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"]
            )

    return finish


def remove_repeats(documents: DataFrame, with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, and `kept`: with with_text the remaining bytes, else null."""
    batch_rows(documents.sparkSession, 1000)
    n = partitions(documents.sparkSession)
    texts = documents.select("doc_id", "text")
    order = ["route", "content", "doc", "uid", "at"]
    asks = texts.mapInArrow(_ask, ASKS).repartition(n, "route").sortWithinPartitions(*order)
    found = asks.mapInArrow(_answer, FOUND).groupBy("doc", "uid").agg(F.collect_list("at").alias("found"))
    # Both joins use one shuffle of the packed texts.
    packed = texts.mapInArrow(_pack, "doc long, uid long, packed binary")
    asked = packed.join(found, ["doc", "uid"], "left").select("doc", "uid", "packed", "found")
    moved = asked.mapInArrow(_cut(with_text), MOVED)
    met = moved.repartition(n, "route").sortWithinPartitions("route", "kind").mapInArrow(_meet, MOVED)
    per = met.groupBy("doc", "uid").agg(
        F.first(F.when(F.col("kind") == 0, F.struct("at", "body")), ignorenulls=True).alias("done"),
        F.collect_list(F.when(F.col("kind") == 2, F.col("body"))).alias("spans"),
    )
    each = packed.join(per, ["doc", "uid"], "left")
    return each.select("doc", "packed", "done.at", "done.body", "spans").mapInArrow(_finish(with_text), KEPT)
