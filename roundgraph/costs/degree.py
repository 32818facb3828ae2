"""The degree model: what a machine receives when nodes are dealt out by hash."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ids import machine_of
from ..tables import GraphTables, degrees


def machine_loads(graph: GraphTables, t: int, seed: int = 0) -> DataFrame:
    """(machine, load): the degrees of its nodes; machines without nodes have load 0."""
    loads = degrees(graph).groupBy(machine_of(F.col("id"), t, seed).alias("machine")).agg(F.sum("degree").alias("load"))
    every = graph.nodes.sparkSession.range(t).select(F.col("id").alias("machine"))
    return every.join(loads, "machine", "left").select("machine", F.coalesce("load", F.lit(0)).cast("long").alias("load"))


def degree_spread(graph: GraphTables, t: int) -> DataFrame:
    """(t, mean, spread): mean load and D = (t - 1) / t^2 * sum of squared degrees."""
    return degrees(graph).agg(
        F.lit(t).alias("t"),
        F.round(F.sum("degree") / t, 6).alias("mean"),
        F.round(F.sum(F.col("degree") * F.col("degree")) * ((t - 1) / (t * t)), 6).alias("spread"),
    )


def degree_variance(graph: GraphTables) -> DataFrame:
    return degrees(graph).agg(F.round(F.var_pop("degree"), 6).alias("variance"))


def degree_histogram(graph: GraphTables) -> DataFrame:
    return degrees(graph).groupBy("degree").agg(F.count("*").alias("nodes"))


def load_moments(graph: GraphTables, t: int, seeds: Sequence[int]) -> DataFrame:
    """(t, mean, variance, spread): of the loads of all machines over many placements, beside the model's D."""
    d = degrees(graph)
    placed = d.select("degree", F.explode(F.array(*(F.struct(F.lit(s).alias("seed"), machine_of(F.col("id"), t, s).alias("machine")) for s in seeds))).alias("at"))
    loads = placed.groupBy("at.seed", "at.machine").agg(F.sum("degree").alias("load"))
    n = t * len(seeds)
    total = F.sum("load")
    moments = loads.agg(F.lit(t).alias("t"), F.round(total / n, 6).alias("mean"), F.round(F.sum(F.col("load") * F.col("load")) / n - (total / n) * (total / n), 6).alias("variance"))
    return moments.crossJoin(degree_spread(graph, t).select("spread"))  # one row each


def cut_load(graph: GraphTables, t: int, seed: int = 0) -> DataFrame:
    """(machine, load): edges of each machine's nodes whose other end lies elsewhere."""
    ends = graph.edges.select(machine_of(F.col("id1"), t, seed).alias("machine"), machine_of(F.col("id2"), t, seed).alias("other"))
    return ends.where("machine <> other").groupBy("machine").agg(F.count("*").alias("load"))


def graph_stats(graph: GraphTables, diameter: bool = False) -> DataFrame:
    """(n, m, mean_degree, max_degree[, diameter]): m counts stored edges; the diameter is a lower bound by two sweeps."""
    stats = degrees(graph).agg(F.count("*").alias("n"), F.sum("degree").alias("m"), F.round(F.avg("degree"), 6).alias("mean_degree"), F.max("degree").alias("max_degree"))
    if not diameter:
        return stats
    from ..algorithms.distance import bfs

    # the sweeps begin at a node of the largest degree; a graph without edges has diameter 0
    far, reached = degrees(graph).orderBy(F.desc("degree"), "id").first(), 0
    if far is not None and far.degree:
        for _ in range(2):
            far = bfs(graph, far.id).where("d is not null").orderBy(F.desc("d"), "id").first()
        reached = far.d
    return stats.withColumn("diameter", F.lit(reached))
