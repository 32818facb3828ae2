"""Breadth-first distances."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.joins import pull_join, push_join
from ..plans.rounds import Meter, RoundRunner
from ..tables import GraphTables


def bfs(graph: GraphTables, source: int | Iterable[int], max_depth: int | None = None, frontier: bool = True, place_edges: bool = False, meter: Meter | None = None) -> DataFrame:
    """(id, d): hops from the nearest source, null where none is reached (within max_depth).

    One push and one pull a level, until a level finds nobody. With ``frontier`` only the last level's nodes
    push: whoever an older level can reach has its distance already. With place_edges the edges are written once in
    buckets by their first end, and no level sends them again.
    """
    sources = [source] if isinstance(source, int) else list(source)
    run = RoundRunner(graph.nodes.sparkSession, meter)
    edges = graph.edges.select("id1", "id2")
    if place_edges:
        edges = run.place(edges, "id1")
    state = graph.nodes.select("id", F.when(F.col("id").isin(sources), F.lit(0)).cast("int").alias("d"))

    def level(i: int) -> bool:
        nonlocal state
        active = state.where(F.col("d") == i - 1) if frontier else state.where("d is not null")
        sent = push_join(active, edges, "id1", {"p": "V.d"}).df
        found = pull_join(state, sent, "id2", {"near": "min(E.p)"}, keep=("d",)).df
        fresh = found.select("id", F.coalesce("d", F.when(F.col("near").isNotNull(), F.lit(i))).cast("int").alias("d"))
        state, seen = run.write(fresh, "level", {"new": F.col("d") == i})
        return seen["new"] == 0

    if max_depth != 0:
        run.until(level, max_depth)
    return state
