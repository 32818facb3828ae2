"""Graphs as a node table (id, ...) and an edge table (id1, id2, ...), checked at construction."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class InvalidGraph(ValueError):
    pass


@dataclass(frozen=True)
class GraphTables:
    """An undirected graph stores both orientations of each edge."""

    nodes: DataFrame
    edges: DataFrame
    directed: bool = False

    def __post_init__(self):
        for table, needed in ((self.nodes, {"id"}), (self.edges, {"id1", "id2"})):
            if missing := needed - set(table.columns):
                raise InvalidGraph(f"columns {sorted(missing)} are missing from {table.columns}")


def validate(graph: GraphTables) -> GraphTables:
    """Raises InvalidGraph for null or repeated node ids, null edge ends and null weights: one pass each."""
    n = graph.nodes.agg(F.count("*").alias("rows"), F.count("id").alias("ids")).first()
    repeated = graph.nodes.groupBy("id").count().where("count > 1").limit(1).count()
    if n.rows != n.ids or repeated:
        raise InvalidGraph("node ids must be unique and not null")
    checked = [c for c in ("id1", "id2", "w") if c in graph.edges.columns]
    bad = graph.edges.where(" or ".join(f"{c} is null" for c in checked)).limit(1).count()
    if bad:
        raise InvalidGraph(f"edges must not have nulls in {checked}")
    return graph


def symmetrize(edges: DataFrame) -> DataFrame:
    """Both orientations of every edge that isn't a loop, once; of parallel edges the lightest."""
    other = [c for c in edges.columns if c not in ("id1", "id2")]
    back = edges.select(F.col("id2").alias("id1"), F.col("id1").alias("id2"), *other)
    both = edges.select("id1", "id2", *other).where("id1 <> id2").unionByName(back.where("id1 <> id2"))
    if not other:
        return both.distinct()
    return both.groupBy("id1", "id2").agg(F.min(F.struct(*other)).alias("v")).select("id1", "id2", *(f"v.{c}" for c in other))


def as_edges(nodes: DataFrame, source: str = "id", target: str = "p", keep: tuple[str, ...] = ()) -> DataFrame:
    """A node table with a pointer column seen as an edge table, for self joins."""
    return nodes.select(F.col(source).alias("id1"), F.col(target).alias("id2"), *keep)


def degrees(graph: GraphTables, direction: str = "out") -> DataFrame:
    """(id, degree) of every node, isolated ones too."""
    end = {"out": "id1", "in": "id2"}[direction]
    counted = graph.edges.groupBy(F.col(end).alias("id")).agg(F.count("*").alias("degree"))
    return graph.nodes.select("id").join(counted, "id", "left").select("id", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("id1").alias("id")).union(edges.select("id2")).distinct()


def column(expression: str | Column) -> Column:
    return F.expr(expression) if isinstance(expression, str) else expression
