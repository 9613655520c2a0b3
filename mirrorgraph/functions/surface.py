"""SQL surface: table functions and views over a graph and its publication."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import Graph, Published
from ..operators import igraph, shapes


@F.udtf(returnType="code string, positions array<int>")
class PatternShrink:
    """graph_shrink(code): the connected proper subgraphs of a pattern."""

    def eval(self, code: str):
        for c, at in shapes.shrink(code):
            yield c, list(at)


def register(spark: SparkSession, g: Graph, published: Published | None = None) -> None:
    """Views graph_vertices, graph_edges, graph_adjacency; functions graph_shrink(code), graph_neighbours(vid),
    graph_degree(vid); with a publication also published_edges, published_mapping, publish_cost."""
    g.vertices.createOrReplaceTempView("graph_vertices")
    g.edges.createOrReplaceTempView("graph_edges")
    g.adjacency().createOrReplaceTempView("graph_adjacency")
    spark.udtf.register("graph_shrink", PatternShrink)
    spark.sql(
        "create or replace temporary function graph_neighbours(v bigint) returns table (nbr bigint) "
        "return select a.nbr from graph_adjacency a where a.vid = graph_neighbours.v"
    )
    spark.sql(
        "create or replace temporary function graph_degree(v bigint) returns bigint "
        "return select count(*) from graph_adjacency a where a.vid = graph_degree.v"
    )
    if published is not None:
        igraph.materialise(published.template, published.vm, g.edges).createOrReplaceTempView("published_edges")
        published.vm.createOrReplaceTempView("published_mapping")
        published.cost.createOrReplaceTempView("publish_cost")
