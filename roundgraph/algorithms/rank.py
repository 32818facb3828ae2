"""Iterative rank by push and pull joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.joins import pull_join, push_join
from ..plans.rounds import Meter, RoundRunner
from ..tables import GraphTables

def pagerank(graph: GraphTables, num_iters: int = 6, alpha: float = 0.15, tol: float | None = None, redistribute_dangling: bool = False, chain: int = 3, place_edges: bool = False, meter: Meter | None = None) -> DataFrame:
    """(id, r): r = alpha / N + (1 - alpha) * sum of r / out-degree over the in-links.

    Without in-links a node has the teleport share alone. The rank of a node without out-links goes nowhere,
    as in the plain formula, unless redistribute_dangling deals it out evenly. tol stops early once the ranks
    move by less in total. The state is written every ``chain`` iterations. With place_edges the edges are written
    once in buckets by their first end, and no iteration sends them again.
    """
    run = RoundRunner(graph.nodes.sparkSession, meter)
    edges = graph.edges.select("id1", "id2")
    if place_edges:
        edges = run.place(edges, "id1")
    state = pull_join(graph.nodes, edges, "id1", {"out_deg": "count(*)"}).df
    state, seen = run.write(state, "degree")
    n = seen["rows"]
    if not n:
        return state.select("id", F.lit(0.0).alias("r")).limit(0)
    state = state.withColumn("r", F.lit(1.0 / n))
    for i in range(1, num_iters + 1):
        run.meter.iterations = i
        sent = push_join(state, edges, "id1", {"p": "V.r / V.out_deg"}).df
        fresh = pull_join(state, sent, "id2", {"s": "sum(E.p)"}, keep=("out_deg", "r")).df
        share = F.lit(alpha / n)
        if redistribute_dangling:
            lost = state.where("out_deg = 0").agg(F.coalesce(F.sum("r"), F.lit(0.0)).alias("lost")).first().lost
            share = F.lit(alpha / n + (1 - alpha) * lost / n)
        fresh = fresh.select("id", "out_deg", (share + (1 - alpha) * F.coalesce("s", F.lit(0.0))).alias("r"), F.col("r").alias("before"))
        if tol is not None or redistribute_dangling or (i % chain == 0 and i < num_iters):
            state, _ = run.write(fresh, "rank")
            moved = state.agg(F.sum(F.abs(F.col("r") - F.col("before"))).alias("d")).first().d if tol is not None else None
            if moved is not None and moved < tol:
                break
        else:
            state = fresh
    return state.select("id", "r")
