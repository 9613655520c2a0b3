"""Occurrences counted and selected from within components, in memory; none is written that is not selected.

Components share no vertex, so what one pass over all occurrences in order of priority takes is what such passes over the
components take. A pass goes by falling degree and number of vertices of that degree: only occurrences of vertices that are
still free are formed at all, and those of vertices that are taken can never be selected. Counts go by least edge, in batches;
those of a component that holds much of the graph are shared out by that edge. What both return is the same as what
patterns.occurrences and disjoint.rounds give.
"""

from __future__ import annotations

import hashlib
import heapq
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, stage
from .graphs import components
from .shapes import canonical

#: Components of up to so many edges are selected from in a task each, which holds so many of its occurrences at once.
LOCAL_EDGES, HELD = 4_000_000, 1_000_000
#: Components of at least so many edges or, by estimate, edge sets, and of this share of all, are counted in so many tasks or more.
SHARED_EDGES, SHARED_SETS, SHARES = 10_000, 5_000_000, 12
#: Vertices of an occurrence, whose pairs are the bits of a number.
MOST_VERTICES = 11
#: The bit of a pair of places, either way.
PAIR_BITS = np.array([[1 << max(x, y) * (max(x, y) - 1) // 2 + min(x, y) if x != y else 0 for y in range(MOST_VERTICES)] for x in range(MOST_VERTICES)], np.int64)
#: Edge sets that a batch may grow to; occurrences written at once.
BATCH, ROWS = 60_000, 20_000
#: The same under a cap.
CAPPED_BATCH = 65_536

#: Of patterns of one edge, a graph of up to so many edges is selected from in one task.
LOCAL_SINGLE = 12_000_000
#: Components of up to so many edges times the cap are enumerated from, under a cap, in a task each.
LOCAL_CAPPED = 20_000_000

OCC = "occ_id string, code string, n_v int, n_e int, vids array<long>, max_deg long, n_max_deg int"
SHAPED = "occ_id string, shape long, n_e int, vids array<long>, max_deg long, n_max_deg int"
SHAPED_NAMES = ["occ_id", "shape", "n_e", "vids", "max_deg", "n_max_deg"]
SHAPED_KINDS = [pa.string(), pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.int64(), pa.int32()]
OCC_NAMES = ["occ_id", "code", "n_v", "n_e", "vids", "max_deg", "n_max_deg"]
OCC_KINDS = [pa.string(), pa.string(), pa.int32(), pa.int32(), pa.list_(pa.int64()), pa.int64(), pa.int32()]


def xxhash64(values: np.ndarray, seed: np.ndarray | int = 42) -> np.ndarray:
    """F.xxhash64 of a column of longs; with the hash of the columns before as seed, of several."""
    p1, p2, p3, p4, p5 = (np.uint64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    turned = lambda x, by: x << np.uint64(by) | x >> np.uint64(64 - by)
    x = np.asarray(seed, np.int64).view(np.uint64) + p5 + np.uint64(8)
    x = turned(x ^ turned(values.astype(np.int64).view(np.uint64) * p2, 31) * p1, 27) * p1 + p4
    x = (x ^ x >> np.uint64(33)) * p2
    x = (x ^ x >> np.uint64(29)) * p3
    return (x ^ x >> np.uint64(32)).view(np.int64)


def named(shape: int) -> tuple[str, tuple[int, ...]]:
    """Code and order of places of a shape (see Part.shapes)."""
    edges = tuple(sorted((low, high) for high in range(1, MOST_VERTICES) for low in range(high) if shape >> (high * (high - 1) // 2 + low) & 1))
    return canonical(edges, max(e[1] for e in edges) + 1)


class Part:
    """Some components: vertices numbered by falling degree, then id; edges numbered in order of their ends' ids."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, ds: np.ndarray, dd: np.ndarray, root: np.ndarray):
        by = np.lexsort((dst, src))
        self.src, self.dst, self.root = src[by], dst[by], root[by]
        ids, first = np.unique(np.concatenate([src, dst]), return_index=True)
        degree = np.concatenate([ds, dd])[first]
        order = np.lexsort((ids, -degree))
        rank = np.empty(len(ids), np.int64)
        rank[order] = np.arange(len(ids))
        self.vid, self.degree = ids[order], np.append(degree[order], -1)  # the last stands for no vertex
        kind = np.int32 if len(ids) < 2**31 - 1 else np.int64
        self.a, self.b = (rank[np.searchsorted(ids, x)].astype(kind) for x in (self.src, self.dst))
        ends = np.concatenate([self.a, self.b])
        self.at = np.concatenate([[0], np.cumsum(np.bincount(ends, minlength=len(ids) + 1))])  # no vertex has no edges
        self.incident = np.tile(np.arange(len(src)), 2)[np.argsort(ends, kind="stable")]
        self.names: dict[int, tuple[str, tuple[int, ...]]] = {}

    def _vertices(self, sets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ends of each set in order, a column a set, and which of them come first. Whole rows are compared, as sets are short."""
        ends = np.concatenate([self.a[sets.T], self.b[sets.T]])
        for turn in range(len(ends)):
            for i in range(turn % 2, len(ends) - 1, 2):
                high = np.maximum(ends[i], ends[i + 1])
                np.minimum(ends[i], ends[i + 1], out=ends[i])
                ends[i + 1] = high
        fresh = np.ones(ends.shape, bool)
        np.not_equal(ends[1:], ends[:-1], out=fresh[1:])
        return ends, fresh

    def _grown(self, now: tuple[np.ndarray, ...], live: np.ndarray, starts: np.ndarray, top: np.ndarray) -> tuple[np.ndarray, ...]:
        """These sets with an edge more. A set's edges are added in one order only, so none is formed twice: first by which of its
        vertices, in order of joining, the edge is at (the first one, if both ends are there), then by number."""
        sets, vertices, at, n_top = now
        n_v = (vertices < len(self.vid)).sum(0)
        places = np.arange(len(vertices))[:, None]
        row, place = np.nonzero(((places >= at) & (places < n_v)).T)
        vertex = vertices[place, row]
        n = self.at[vertex + 1] - self.at[vertex]
        edge = self.incident[np.repeat(self.at[vertex] - np.cumsum(n) + n, n) + np.arange(n.sum())]
        row, place = np.repeat(row, n), np.repeat(place, n)
        ok = live[edge] & (~starts[edge] | (edge > sets[0][row]))
        if len(sets) > 1:
            ok &= (place > at[row]) | (edge > sets[-1][row])
        row, place, edge = row[ok], place[ok], edge[ok]
        other = self.a[edge] + self.b[edge] - vertices[place, row]
        ok, new = np.ones(len(edge), bool), np.ones(len(edge), bool)
        for i, own in enumerate(vertices):
            met = own[row] == other
            new &= ~met
            ok &= ~met | (place < i)
        row, place, edge, other, new = row[ok], place[ok], edge[ok], other[ok], new[ok]
        grown = np.concatenate([vertices[:, row], np.full((1, len(row)), len(self.vid), vertices.dtype)])
        grown[n_v[row][new], np.flatnonzero(new)] = other[new]
        return np.concatenate([sets[:, row], edge[None]]), grown, place, n_top[row] + (new & top[other])

    def sets(
        self,
        size: int,
        live: np.ndarray,
        starts: np.ndarray,
        roots: np.ndarray | None = None,
        top: np.ndarray | None = None,
        n_top: int = 0,
        shorter: bool = False,
    ) -> Iterator[np.ndarray]:
        """Connected sets of `size` live edges that hold one of starts, each once, in batches: each is grown from its least start.
        roots: only those whose least start is one of these. top: only those with n_top of these vertices. shorter: also those of
        1, 2, ... edges that they are grown from. Batches are grown to the full size one after the other, so that what is held at
        once does not depend on how many sets there are."""
        left = np.flatnonzero(starts) if roots is None else roots
        marked = np.zeros(len(self.vid), bool) if top is None else top
        ends = np.stack([self.a[left], self.b[left]])
        waiting = [(left[None, :], ends, np.zeros(len(left), np.int64), marked[ends].sum(0))]
        while waiting:
            now = waiting.pop()
            length = len(now[0])
            if top is not None:  # an edge more is a vertex more at most
                ok = (now[3] <= n_top) & (now[3] + size - length >= n_top)
                now = tuple(x[..., ok] for x in now)
            if not now[0].size:
                continue
            n = (self.at[now[1][1:] + 1] - self.at[now[1][1:]]).sum(0) if length < size else np.zeros(len(now[2]), np.int64)
            cut = max(1, int(np.searchsorted(np.cumsum(n), BATCH, "right")))
            if cut < len(n):
                waiting.append(tuple(x[..., cut:] for x in now))
                now = tuple(x[..., :cut] for x in now)
            if shorter or length == size:
                yield np.sort(now[0].T, 1)
            if length < size:
                waiting.append(self._grown(now, live, starts, marked))

    def capped(self, z: int, cap: int) -> Iterator[np.ndarray]:
        """Sets of 1, 2, ... z edges as patterns.edge_sets has them under a cap: grown from those kept before, and of each least
        vertex the first ones by patterns.by_hash. What cannot be among these is dropped before its edges are written out."""
        places = np.unique(self.src, return_inverse=True)[1]  # of the least vertex, by edge
        own = xxhash64(self.dst, xxhash64(self.src))
        now, mixed = np.arange(len(self.src))[:, None], own
        yield now
        for length in range(2, z + 1):
            kept, codes = np.zeros((0, length), np.int64), np.zeros(0, np.int64)
            last = np.full(places.max(initial=-1) + 1, np.iinfo(np.int64).max)  # hash of the last one kept, by least vertex
            ends, fresh = (np.ascontiguousarray(x.T) for x in self._vertices(now))
            deal = np.random.default_rng(0).permutation(len(now))  # so that the first ones give every vertex a bound
            room = np.cumsum(((self.at[ends + 1] - self.at[ends]) * fresh).sum(1)[deal])
            cuts = np.searchsorted(room, np.arange(CAPPED_BATCH, room[-1], CAPPED_BATCH)) if len(now) else []
            parts, n_new = [(kept, codes)], 0
            for i, part in enumerate(np.split(deal, cuts)):
                row, vertex = np.nonzero(fresh[part])[0], ends[part][fresh[part]]
                n = self.at[vertex + 1] - self.at[vertex]
                owner = part[np.repeat(row, n)]
                edge = self.incident[np.repeat(self.at[vertex] - np.cumsum(n) + n, n) + np.arange(n.sum())]
                code = mixed[owner] ^ own[edge]
                ok = np.flatnonzero(xxhash64(code) <= last[np.minimum(places[now[owner, 0]], places[edge])])
                ok = ok[(now[owner[ok]] != edge[ok, None]).all(1)]
                parts.append((np.sort(np.concatenate([now[owner[ok]], edge[ok, None]], 1), 1), code[ok]))
                n_new += len(ok)
                if n_new < max(CAPPED_BATCH, len(kept)) and i < len(cuts):
                    continue
                kept, codes = (np.concatenate(x) for x in zip(*parts, strict=True))
                mark, place = xxhash64(codes), places[kept[:, 0]]
                order = np.lexsort((mark, place))
                same = (np.diff(mark[order]) == 0) & (np.diff(place[order]) == 0)
                alike = ~(np.diff(kept[order], axis=0) != 0).any(1)
                if (same & ~alike).any():  # different sets of one hash
                    order = np.lexsort((*kept.T[::-1], mark, place))
                    alike = ~(np.diff(kept[order], axis=0) != 0).any(1)
                order = order[np.append(True, ~alike)[: len(order)]]
                head = np.append(True, np.diff(place[order]) != 0)[: len(order)]
                at = np.arange(len(order))
                order = order[at - at[head][np.cumsum(head) - 1] < cap]
                kept, codes, mark, place = kept[order], codes[order], mark[order], place[order]
                full = np.flatnonzero(np.bincount(place, minlength=len(last)) >= cap)
                last[full] = mark[np.searchsorted(place, full, "right") - 1]
                parts, n_new = [(kept, codes)], 0
            now, mixed = kept, codes
            yield now

    def shapes(self, sets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Vertices of each set in order (then the number of none), and its edges as bits of pairs of their places."""
        ends, fresh = self._vertices(sets)
        vertices = np.full((sets.shape[1] + 1, len(sets)), len(self.vid), ends.dtype)
        at, place = np.arange(len(sets)), np.zeros(len(sets), np.int64)
        for end, first in zip(ends, fresh, strict=True):
            place += first
            vertices[place - 1, at] = end
        shape = np.zeros(len(sets), np.int64)
        for own in np.ascontiguousarray(sets.T):
            x, y = np.zeros((2, len(sets)), np.uint8)
            for vertex in vertices:
                x += vertex < self.a[own]
                y += vertex < self.b[own]
            shape |= PAIR_BITS[x, y]
        return vertices.T, shape

    def name(self, shape: int) -> tuple[str, tuple[int, ...]]:
        if shape not in self.names:
            self.names[shape] = named(shape)
        return self.names[shape]

    def rows(self, sets: np.ndarray) -> pa.RecordBatch:
        """occ_id, shape, n_e, vids (in order of number), max_deg, n_max_deg of these sets."""
        vertices, shape = self.shapes(sets)
        most = self.degree[vertices[:, 0]]
        n_most = (self.degree[vertices] == most[:, None]).sum(1)
        there = vertices < len(self.vid)
        starts = np.append(0, np.cumsum(there.sum(1)))
        columns = [[self._id(own) for own in sets], shape, np.full(len(sets), sets.shape[1]), pa.ListArray.from_arrays(pa.array(starts, pa.int32()), pa.array(self.vid[vertices[there]], pa.int64())), most, n_most]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, SHAPED_KINDS, strict=True)], names=SHAPED_NAMES)

    def counts(self, z: int, share: int = 0, shares: int = 1) -> Iterator[tuple[int, int, str, int]]:
        """(root, edges, code, n) of sets of 1 to z edges; of several shares, those whose least edge is in this one."""
        every = np.ones(len(self.src), bool)
        roots, place = np.unique(self.root, return_inverse=True)
        seen: Counter = Counter()
        for sets in self.sets(z, every, every, np.arange(share, len(self.src), shares), shorter=True):
            which, found = pd.factorize(self.shapes(sets)[1])
            n = np.bincount(which * len(roots) + place[sets[:, 0]], minlength=len(found) * len(roots)).reshape(len(found), -1)
            for i, at in zip(*np.nonzero(n), strict=True):
                seen[int(roots[at]), sets.shape[1], self.name(int(found[i]))[0]] += int(n[i, at])
        yield from ((*key, n) for key, n in seen.items())

    def _id(self, edges: np.ndarray) -> str:
        return hashlib.md5(repr(list(zip(self.src[edges].tolist(), self.dst[edges].tolist(), strict=True))).encode()).hexdigest()

    def _hash(self, edges: np.ndarray) -> str:
        """By which occurrences of one class come, as in disjoint.rounds."""
        return hashlib.md5(self._id(edges).encode()).hexdigest()

    def _first(self, batches: Iterator[np.ndarray], codes: set[str]) -> tuple[dict[str, list], bool]:
        """Of these sets, those of the codes, by code, with the order of their places; and whether some were left out. No more than HELD
        are kept, the first ones by code and hash."""
        groups: dict[str, list] = defaultdict(list)
        least_out: tuple[str, str] | None = None
        held = 0
        for sets in batches:
            which, found = pd.factorize(self.shapes(sets)[1])
            ends = np.cumsum(np.bincount(which, minlength=len(found)))
            for shape, own in zip(found.tolist(), np.split(np.argsort(which, kind="stable"), ends[:-1]), strict=True):
                code, order = self.name(shape)
                if code not in codes or least_out and code > least_out[0]:
                    continue
                rows = sets[own].astype(np.int32)
                if least_out and code == least_out[0]:
                    rows = rows[[self._hash(x) < least_out[1] for x in rows]]
                groups[code].append((rows, order))
                held += len(rows)
            while held > HELD and len(groups) > 1:
                last = max(groups)
                held -= sum(len(rows) for rows, _ in groups.pop(last))
                least_out = last, ""
            if held > HELD:
                (code, parts), = groups.items()
                hashes = [[self._hash(x) for x in rows] for rows, _ in parts]
                least_out = code, sorted(h for own in hashes for h in own)[HELD // 2]
                parts[:] = [(rows[[h < least_out[1] for h in own]], order) for (rows, order), own in zip(parts, hashes, strict=True)]
                held = sum(len(rows) for rows, _ in parts)
        return groups, least_out is not None

    def chosen(self, wanted: dict[int, set[str]]) -> Iterator[tuple]:
        """Rows of OCC: what one pass over all occurrences of the wanted codes (by size) takes, in order of synth.by_priority.
        Where these are more than are held at once, the first ones are gone through, then those that are still open."""
        busy = np.zeros(len(self.vid) + 1, bool)
        degree = self.degree[:-1]
        for size in sorted(wanted, reverse=True):
            for d in np.unique(degree)[::-1].tolist():
                top, m = degree == d, size + 1
                while m:
                    free = ~busy[:-1] & (degree <= d)
                    live = free[self.a] & free[self.b]
                    starts = live & (top[self.a] | top[self.b])
                    if not starts.any():
                        break
                    groups, more = self._first(self.sets(size, live, starts, None, top, m), wanted[size])
                    for code, parts in sorted(groups.items()):
                        rows = []
                        for sets, order in parts:
                            open_ = ~(busy[self.a[sets]] | busy[self.b[sets]]).any(1)
                            if open_.any():
                                edges = sets[open_]
                                vertices = self.shapes(edges)[0][:, list(order)]
                                for own, of in zip(edges, vertices.tolist(), strict=True):
                                    key = self._id(own)
                                    rows.append((hashlib.md5(key.encode()).hexdigest(), key, of))
                        rows.sort()
                        for _, key, of in rows:
                            if not busy[of].any():
                                busy[of] = True
                                yield key, code, len(of), size, self.vid[of].tolist(), d, m
                    m -= not more


def _whole(batches: Iterator[pa.RecordBatch]) -> Part | None:
    found = [b for b in batches if b.num_rows]
    return Part(*(np.concatenate([b.column(i).to_numpy() for b in found]) for i in range(5))) if found else None


def _rows(rows: list[tuple], names: list[str], kinds: list[pa.DataType]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) if rows else [[] for _ in names]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=names)


def _apart(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of OCC: what one pass over all edges (src, dst), which come in one partition, takes in order of synth.by_priority."""
    found = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
    if not found:
        return
    src, dst = (np.concatenate(x) for x in zip(*found, strict=True))
    del found
    ids = np.union1d(np.unique(src), np.unique(dst))
    a, b = (np.searchsorted(ids, x).astype(np.int32) for x in (src, dst))
    del src, dst
    degree = np.bincount(a, minlength=len(ids)) + np.bincount(b, minlength=len(ids))
    most = np.maximum(degree[a], degree[b]).astype(np.int32)
    order = np.argsort(-most, kind="stable")
    cuts = np.flatnonzero(np.diff(most[order])) + 1
    busy, rows = np.zeros(len(ids), bool), []
    for group in np.split(order, cuts):
        both = degree[a[group]] == degree[b[group]]
        for own, m in ((group[both], 2), (group[~both], 1)):
            own = own[~(busy[a[own]] | busy[b[own]])]
            keyed = []
            for x, y in zip(a[own].tolist(), b[own].tolist(), strict=True):
                key = hashlib.md5(f"[({ids[x]}, {ids[y]})]".encode()).hexdigest()
                keyed.append((hashlib.md5(key.encode()).hexdigest(), key, x, y))
            for _, key, x, y in sorted(keyed):
                if not (busy[x] or busy[y]):
                    busy[x] = busy[y] = True
                    d = max(int(degree[x]), int(degree[y]))
                    rows.append((key, "2:0-1", 2, 1, [int(ids[v]) for v in sorted((x, y), key=lambda v: (-degree[v], v))], d, m))
        if len(rows) >= ROWS:
            yield _rows(rows, OCC_NAMES, OCC_KINDS)
            rows = []
    yield _rows(rows, OCC_NAMES, OCC_KINDS)


def _tagged(g: Graph, degrees: DataFrame) -> DataFrame:
    """src, dst, ds, dd, root: edges with the degrees of their ends, and the component."""
    degree = lambda vid, name: degrees.select(F.col("vid").alias(vid), F.col("degree").alias(name))
    roots = components(g).select(F.col("vid").alias("src"), "root")
    tagged = g.edges.join(degree("src", "ds"), "src").join(degree("dst", "dd"), "dst").join(roots, "src")
    return stage(tagged.select("src", "dst", "ds", "dd", "root"), "tagged")


def _tasks(sizes: DataFrame, n: int, total: int) -> DataFrame:
    """root, task: components that are a quarter of a task's part or more (4 n at most come to the driver) go, larger ones first, to
    the task of n that has least so far; the others are many, and go by hash."""
    large = sizes.where(F.col("count") * (4 * n) >= total).orderBy(-F.col("count"), "root")
    load = [(0, task) for task in range(n)]
    rows = []
    for r in large.collect():
        edges, task = heapq.heappop(load)
        heapq.heappush(load, (edges + r["count"], task))
        rows.append((r["root"], task))
    fixed = F.broadcast(sizes.sparkSession.createDataFrame(rows, "root long, __task int"))
    return sizes.join(fixed, "root", "left").select("root", F.coalesce("__task", F.pmod(F.xxhash64("root"), F.lit(n)).cast("int")).alias("task"))


def selected(g: Graph, degrees: DataFrame, z: int, k: int, shared: dict | None = None) -> tuple[DataFrame, int, list[tuple[str, int]]] | None:
    """Of the occurrences of patterns of z edges and of the classes of small components, those of classes with k or more that a
    pass in order of priority takes (schema OCC); how many occurrences there are; and those classes of small components (code,
    edges). None if a component is too large for a task. shared: keeps what selections from one graph have in common: counts do not
    depend on k, and what is taken only does as far as other classes have k."""
    if z + 1 > MOST_VERTICES:
        return None
    if z == 1:  # the whole graph in one task: two numbers an edge
        total = g.edges.limit(LOCAL_SINGLE + 1).count()
        if total > LOCAL_SINGLE:
            return None
        apart = g.edges.select("src", "dst").where(F.lit(total >= k)).repartition(1).mapInArrow(_apart, OCC)
        return stage(apart, "chosen"), total, []
    shared = {} if shared is None else shared
    if z not in shared:
        shared[z] = _counted(g, degrees, z)
    if shared[z] is None:
        return None
    dealt, frequencies, classes = shared[z]
    wanted: dict[int, set[str]] = defaultdict(set)
    for (size, code), n in frequencies.items():
        if n >= k:
            wanted[size].add(code)
    wanted = dict(wanted)

    def select(batches):
        if wanted and (part := _whole(batches)):
            yield _rows(list(part.chosen(wanted)), OCC_NAMES, OCC_KINDS)

    key = z, frozenset((size, code) for size, codes in wanted.items() for code in codes)
    if key not in shared:
        shared[key] = stage(dealt.mapInArrow(select, OCC), "chosen")
    return shared[key], sum(frequencies.values()), classes


def _counted(g: Graph, degrees: DataFrame, z: int) -> tuple[DataFrame, dict[tuple[int, str], int], list[tuple[str, int]]] | None:
    """Edges dealt to tasks by component, how often there is each class (edges, code) of z edges and of small components, and the
    latter classes; see selected()."""
    tagged = _tagged(g, degrees)
    near = F.sum(F.col("ds") + F.col("dd") - 2).cast("double")  # an edge more is one of those next to an edge
    n_sets = (F.col("count") * F.pow(F.col("near") / F.col("count"), F.lit(z - 1))).alias("sets")
    sizes = stage(tagged.groupBy("root").agg(F.count(F.lit(1)).alias("count"), near.alias("near")).select("root", "count", n_sets), "sizes")
    most = sizes.agg(F.max("count"), F.sum("count"), F.sum("sets")).first()
    if (most[0] or 0) > LOCAL_EDGES:
        return None
    n = max(SHARES, 2 * g.spark.sparkContext.defaultParallelism, min(2000, (most[1] or 0) // 20_000 + 1))
    n_shares = max(SHARES, 2 * g.spark.sparkContext.defaultParallelism)
    many = (F.col("count") >= max(SHARED_EDGES, (most[1] or 0) // SHARES)) | (F.col("sets") >= max(SHARED_SETS, (most[2] or 0) / SHARES))
    large = sizes.where(many).select("root")  # no more than twice SHARES
    tasks = stage(_tasks(sizes, n, most[1] or 0), "tasks")
    dealt = tagged.join(tasks, "root").select(*tagged.columns, "task").repartitionById(n, F.col("task")).drop("task")

    def count(batches):
        found = [b for b in batches if b.num_rows]
        if not found:
            return
        src, dst, root, share = (np.concatenate([b.column(i).to_numpy() for b in found]) for i in range(4))
        for own in (share < 0, share == max(0, share.max())):  # components that are here whole; large ones, all of them in each share
            if own.any():
                none = np.zeros(own.sum(), np.int64)  # codes are the same in any order of vertices
                part = Part(src[own], dst[own], none, none, root[own])
                for at in np.unique(share[share >= 0]).tolist() if share[own][0] >= 0 else [None]:
                    rows = list(part.counts(z) if at is None else part.counts(z, at, n_shares))
                    yield _rows(rows, ["root", "n_e", "code", "n"], [pa.int64(), pa.int32(), pa.string(), pa.int64()])

    shares = F.when(F.col("__large").isNull(), F.array(F.lit(-1))).otherwise(F.sequence(F.lit(0), F.lit(n_shares - 1)))
    asked = tagged.join(F.broadcast(large.withColumn("__large", F.lit(1))), "root", "left").select("src", "dst", "root", F.explode(shares).alias("share"))
    by = F.when(F.col("share") < 0, F.col("task")).otherwise(F.col("share"))
    counted = asked.join(tasks, "root").select("src", "dst", "root", "share", by.alias("task")).repartitionById(n, F.col("task"))
    counted = counted.drop("task").mapInArrow(count, "root long, n_e int, code string, n long")
    counted = stage(counted.groupBy("root", "n_e", "code").agg(F.sum("n").alias("n")), "counts")
    whole = counted.join(sizes, "root").where(F.col("n_e") == F.col("count"))
    classes = [(r["code"], r["n_e"]) for r in whole.where(F.col("n_e") < z).select("code", "n_e").distinct().collect()]  # no more than shapes
    asked = counted.where(F.col("n_e") == z)
    if classes:
        asked = asked.unionByName(counted.where((F.col("n_e") < z) & F.col("code").isin([c for c, _ in classes])))
    frequencies = {(r["n_e"], r["code"]): r["n"] for r in asked.groupBy("n_e", "code").agg(F.sum("n").alias("n")).collect()}  # no more than shapes
    return dealt, frequencies, classes


def capped(g: Graph, degrees: DataFrame, z: int, cap: int, classes: list[tuple[str, int]]) -> DataFrame | None:
    """Occurrences (schema OCC) of patterns of z edges, and of these classes of fewer (code, edges), as patterns.occurrences gives
    them under a cap. None if a component is too large for a task."""
    if z + 1 > MOST_VERTICES:
        return None
    tagged = _tagged(g, degrees)
    most = tagged.groupBy("root").count().agg(F.max("count"), F.count(F.lit(1))).first()
    if (most[0] or 0) * cap > LOCAL_CAPPED:
        return None
    wanted: dict[int, set[str]] = defaultdict(set)
    for code, n in classes:
        wanted[n].add(code)
    wanted = dict(wanted)

    def form(batches):
        if part := _whole(batches):
            for size, sets in enumerate(part.capped(z, cap), 1):
                if size == z or size in wanted:
                    for first in range(0, len(sets), ROWS):
                        yield part.rows(sets[first : first + ROWS])

    def name(batches):
        names: dict[int, tuple[str, tuple[int, ...]]] = {}
        for batch in batches:
            rows = []
            for key, shape, size, vids, d, m in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if shape not in names:
                    names[shape] = named(shape)
                code, order = names[shape]
                if size == z or code in wanted[size]:
                    rows.append((key, code, len(vids), size, [vids[i] for i in order], d, m))
            yield _rows(rows, OCC_NAMES, OCC_KINDS)

    n = max(int(g.spark.conf.get("spark.sql.shuffle.partitions")), min(2000, most[1] or 1))
    shaped = tagged.repartition(n, "root").mapInArrow(form, SHAPED)
    return shaped.repartition(n, "shape").mapInArrow(name, OCC)  # equal shapes are named once
