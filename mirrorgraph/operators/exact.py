"""Exact optimum on tiny graphs, as a test oracle; plain Python under a size guard."""

from __future__ import annotations

from itertools import combinations, permutations


def best(n: int, edges: list[tuple[int, int]], k: int) -> tuple[int, int]:
    """Least (gap, edit distance) over all k-isomorphic graphs on vertices 0..n-1, k | n."""
    if n > 8 or n % k:
        raise ValueError("for up to 8 vertices, in multiples of k")
    size, have = n // k, {tuple(sorted(e)) for e in edges}
    seen: set = set()
    least = None
    slots = list(combinations(range(size), 2))
    for order in permutations(range(n)):
        columns = [order[i * size : (i + 1) * size] for i in range(k)]
        if columns[0][0] != 0 or list(columns[0]) != sorted(columns[0]):
            continue
        groups = tuple(sum(tuple(sorted((c[a], c[b]))) in have for c in columns) for a, b in slots)
        inside = sum(groups)
        key = (tuple(sorted(groups)), inside)
        if key in seen:
            continue
        seen.add(key)
        ordered = sorted(groups, reverse=True)
        for x in range(len(ordered) + 1):
            kept = sum(ordered[:x])
            cost = (abs(k * x - len(have)), k * x + len(have) - 2 * kept)
            least = cost if least is None or cost < least else least
    return least
