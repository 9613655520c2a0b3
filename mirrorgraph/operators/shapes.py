"""Small connected subgraphs: canonical form, shrinking, embedding; plain Python on at most a handful of vertices."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import product

Edges = tuple[tuple[int, int], ...]


def _orders(members: list[int], alike: list[frozenset]) -> Iterator[tuple[int, ...]]:
    """Permutations of members, first ones first, in which vertices with equal neighbours stand in order."""
    if not members:
        yield ()
        return
    taken = set()
    for i, v in enumerate(members):
        if alike[v] not in taken:
            taken.add(alike[v])
            for rest in _orders(members[:i] + members[i + 1 :], alike):
                yield (v, *rest)


@lru_cache(maxsize=200_000)
def canonical(edges: Edges, n: int) -> tuple[str, tuple[int, ...]]:
    """(code, order): equal codes for isomorphic graphs on 0..n-1; order[p] is the vertex at canonical position p.

    Vertices are split by repeated degree refinement; the least edge list over the orders that respect the split is
    taken, the first of equals, so earlier numbers win among automorphic choices. Vertices with the same neighbours
    stay in order: to swap them changes no edge list, so a star has one order and not as many as its leaves allow."""
    near: list[list[int]] = [[] for _ in range(n)]
    for a, b in edges:
        near[a].append(b)
        near[b].append(a)
    colour = [len(x) for x in near]
    for _ in range(n):
        keys = [(colour[v], tuple(sorted(colour[w] for w in near[v]))) for v in range(n)]
        names = {key: i for i, key in enumerate(sorted(set(keys)))}
        new = [names[key] for key in keys]
        if len(names) == len(set(colour)):
            break
        colour = new
    classes: dict[tuple[int, int], list[int]] = {}
    for v in range(n):
        classes.setdefault((-len(near[v]), colour[v]), []).append(v)
    best, chosen = None, None
    alike = [frozenset(x) for x in near]
    for parts in product(*(_orders(classes[c], alike) for c in sorted(classes))):
        order = [v for part in parts for v in part]
        place = {v: i for i, v in enumerate(order)}
        form = tuple(sorted((min(place[a], place[b]), max(place[a], place[b])) for a, b in edges))
        if best is None or form < best:
            best, chosen = form, tuple(order)
    code = f"{n}:" + ",".join(f"{a}-{b}" for a, b in best)
    return code, chosen


def template(code: str) -> tuple[int, Edges]:
    """Number of vertices and edges of a code."""
    n, _, text = code.partition(":")
    return int(n), tuple(tuple(map(int, e.split("-"))) for e in text.split(",") if e)


def code_of(edges: list[tuple[int, int]], order_key=None) -> tuple[str, list[int]]:
    """Code and vertices in canonical order of an edge list over any ids; order_key ranks automorphic choices."""
    ids = sorted({v for e in edges for v in e}, key=order_key)
    place = {v: i for i, v in enumerate(ids)}
    code, order = canonical(tuple(sorted((min(place[a], place[b]), max(place[a], place[b])) for a, b in edges)), len(ids))
    return code, [ids[i] for i in order]


def connected(edges: Edges) -> bool:
    if not edges:
        return True
    left, seen = list(edges[1:]), set(edges[0])
    while left:
        met = [e for e in left if seen & set(e)]
        if not met:
            return False
        seen.update(v for e in met for v in e)
        left = [e for e in left if e not in met]
    return True


@lru_cache(maxsize=4096)
def shrink(code: str) -> tuple[tuple[str, tuple[int, ...]], ...]:
    """Connected proper subgraphs of a pattern, larger first, down to one vertex: (code, pattern positions in the
    subgraph's own order), every placement once."""
    n, edges = template(code)
    out, level, seen = [], {edges}, set()
    while level:
        below = set()
        for e in level:
            for i in range(len(e)):
                rest = e[:i] + e[i + 1 :]
                if rest and rest not in seen and connected(rest):
                    seen.add(rest)
                    below.add(rest)
                    out.append((-len(rest), *code_of(list(rest))))
        level = below
    out += [(0, "1:", [v]) for v in range(n)]
    return tuple((c, tuple(vids)) for _, c, vids in sorted(out, key=lambda x: (x[0], x[1], x[2])))


@lru_cache(maxsize=4096)
def contains(big: str, small: str) -> tuple[int, ...] | None:
    """Positions of `big` that carry `small`'s positions in order, or None."""
    if big == small:
        return tuple(range(template(big)[0]))
    for code, at in shrink(big):
        if code == small:
            return at
    return None
