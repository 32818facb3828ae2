"""Induced and sampled subgraphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ids import uniform
from ..tables import GraphTables


def induced_subgraph(graph: GraphTables, keep: DataFrame) -> GraphTables:
    """The nodes of keep (id) and the edges that have both ends there: two semi joins, no value is copied."""
    ids = keep.select("id").distinct()
    edges = graph.edges.join(ids.withColumnRenamed("id", "id1"), "id1", "left_semi").join(ids.withColumnRenamed("id", "id2"), "id2", "left_semi")
    return GraphTables(graph.nodes.join(ids, "id", "left_semi"), edges.select(*graph.edges.columns), graph.directed)


def sample_subgraph(graph: GraphTables, percent: int, seed: int = 1) -> GraphTables:
    """Induced by the nodes whose pseudo-random number is under percent; the predicate needs no join at all."""
    if percent >= 100:
        return graph

    def inside(name: str):
        return uniform(F.col(name), seed) < percent / 100

    return GraphTables(graph.nodes.where(inside("id")), graph.edges.where(inside("id1") & inside("id2")), graph.directed)
