"""The facade: graph and k in, published graph out."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..model import Graph, Published
from ..operators import cost, igraph, synth


def mapping(g: Graph, k: int, method: str = "frequency", **options) -> tuple[DataFrame, dict]:
    """method: frequency, or single_vertex (by degree), single_id, single_hash."""
    if k < 1:
        raise ValueError("k must be at least 1")
    if method == "frequency":
        n = g.vertices.count()
        if n and k > n:
            raise ValueError("k exceeds the number of vertices")
        return synth.frequency(g, k, **options)
    order = {"single_vertex": "degree", "single_id": "id", "single_hash": "hash"}[method]
    return synth.baseline(g, k, order, **options), {}


def publish(g: Graph, k: int, method: str = "frequency", cut: str = "balanced", **options) -> Published:
    """The mapping, the template (the published graph's quotient, one k-th of its size) and the account. The edges
    themselves come from igraph.materialise(template, vm)."""
    vm, counters = mapping(g, k, method, **options)
    template, c = igraph.complete_edges(g, vm, k, cut)
    account = g.spark.createDataFrame([cost.row(c, g.vertices.count())], cost.SCHEMA)
    return Published(vm, template, account, counters)
