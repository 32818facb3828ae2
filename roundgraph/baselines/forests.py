"""Competing spanning forest methods, which hold whole subgraphs in one task."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ids import machine_of
from ..plans.rounds import BudgetExceeded, Meter, RoundRunner
from ..tables import GraphTables
from .local import local_msf

EDGE = "id1 long, id2 long, w double"


def _canonical(edges: DataFrame, weight: str) -> DataFrame:
    return edges.where("id1 <> id2").select(F.least("id1", "id2").alias("id1"), F.greatest("id1", "id2").alias("id2"), F.col(weight).cast("double").alias("w")).distinct()


def _greedy(rows: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame(local_msf(zip(rows.id1.tolist(), rows.id2.tolist(), rows.w.tolist())), columns=["id1", "id2", "w"]).astype({"id1": "int64", "id2": "int64", "w": "float64"})


def _finish(edges: DataFrame, budget: int | None, meter: Meter, what: str) -> DataFrame:
    """The last step on one task, which is the point of these methods' limit."""
    rows = edges.count()
    meter.max_group_rows = max(meter.max_group_rows, rows)
    if budget is not None and rows > budget:
        raise BudgetExceeded(f"{what}: {rows} edges on one machine")

    def one(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = list(batches)
        yield _greedy(pd.concat(parts) if parts else pd.DataFrame({"id1": [], "id2": [], "w": []}))

    return edges.coalesce(1).mapInPandas(one, EDGE)


def _largest(edges: DataFrame, keys: list[str]) -> int:
    return int(edges.groupBy(*keys).count().agg(F.max("count")).first()[0] or 0)


def msf_one_round(graph: GraphTables, k: int = 4, weight: str = "w", memory_budget_rows: int | None = None, meter: Meter | None = None) -> DataFrame:
    """(id1, id2, w): k groups of nodes, the forest of each of the k(k-1)/2 subgraphs of two groups, then the
    forest of their union on one machine. An edge inside one group is in k - 1 of the subgraphs."""
    run = RoundRunner(graph.nodes.sparkSession, meter)
    edges = _canonical(graph.edges, weight).withColumn("a", machine_of(F.col("id1"), k)).withColumn("b", machine_of(F.col("id2"), k))
    others = F.filter(F.sequence(F.lit(0), F.lit(k - 1)), lambda g: g != F.col("a"))
    mate = F.when(F.col("a") == F.col("b"), others).otherwise(F.array(F.col("b").cast("int")))
    if k == 1:
        mate = F.array(F.lit(0))
    copies = edges.withColumn("m", F.explode(mate)).select(F.least("a", "m").alias("i"), F.greatest("a", "m").alias("j"), "id1", "id2", "w")
    largest = _largest(copies, ["i", "j"])
    run.meter.max_group_rows = max(run.meter.max_group_rows, largest)
    if memory_budget_rows is not None and largest > memory_budget_rows:
        raise BudgetExceeded(f"one round: a subgraph of {largest} edges on one machine")
    parts, _ = run.write(copies.groupBy("i", "j").applyInPandas(lambda rows: _greedy(rows), EDGE).distinct(), "subforests")
    return _finish(parts, memory_budget_rows, run.meter, "one round")


def msf_multi_round(graph: GraphTables, eps: float = 0.5, l: int | None = None, weight: str = "w", memory_budget_rows: int | None = None, meter: Meter | None = None) -> DataFrame:  # noqa: E741
    """(id1, id2, w): edges in l parts, of each part its forest, until few enough are left for one machine.

    Without l there are ceil(edges / n^(1 + eps)) parts; each keeps n - 1 edges at most, so the edges shrink by
    about n^eps a round.
    """
    run = RoundRunner(graph.nodes.sparkSession, meter)
    state, seen = run.write(_canonical(graph.edges, weight), "edges")
    n, rows = graph.nodes.count(), seen["rows"]
    room = max(1, n) ** (1 + eps)

    def iteration(i: int) -> bool:
        nonlocal state, rows
        if rows <= room:
            return True
        parts = l or math.ceil(rows / room)
        dealt = state.withColumn("part", F.pmod(F.xxhash64("id1", "id2", F.lit(i)), F.lit(parts)))
        largest = _largest(dealt, ["part"])
        run.meter.max_group_rows = max(run.meter.max_group_rows, largest)
        if memory_budget_rows is not None and largest > memory_budget_rows:
            raise BudgetExceeded(f"multi round: a part of {largest} edges on one machine")
        state, seen = run.write(dealt.groupBy("part").applyInPandas(lambda p: _greedy(p), EDGE), "edges")
        shrunk, rows = seen["rows"] < rows, seen["rows"]
        return not shrunk

    run.until(iteration)
    return _finish(state, memory_budget_rows, run.meter, "multi round")
