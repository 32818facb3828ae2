"""Generic dataflow joins for rank, distance and keyword search: nothing stays placed, each pair moves twice.

Every iteration joins the whole edge table with the whole node table and groups the result again. With ``jobs`` = 2,
as dataflow languages on map and reduce do it, these are two jobs with a written table in between; with 1 the
state alone is written. Spark picks the join, under the same settings as ours. With ``cogroup`` the join loads whole
key groups in memory.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algorithms.keyword import tokens
from ..plans.rounds import Meter, RoundRunner
from ..tables import GraphTables


def load_and_join(nodes: DataFrame, edges: DataFrame, value: str, kind: str) -> DataFrame:
    """(id2, value): the join by cogrouped key groups, each loaded before its pairs are made."""
    import pandas as pd

    def pair(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        return right.merge(left, left_on="id1", right_on="id")[["id2", value]]

    return nodes.groupBy("id").cogroup(edges.groupBy("id1")).applyInPandas(pair, f"id2 long, {value} {kind}")


def pagerank_generic(graph: GraphTables, num_iters: int = 6, alpha: float = 0.15, cogroup: bool = False, jobs: int = 2, meter: Meter | None = None) -> DataFrame:
    run = RoundRunner(graph.nodes.sparkSession, meter)
    n = graph.nodes.count()
    out = graph.edges.groupBy("id1").agg(F.count("*").alias("out_deg"))
    state = graph.nodes.select("id", F.lit(1.0 / n if n else 0.0).alias("r"))
    for i in range(1, num_iters + 1):
        run.meter.iterations = i
        loaded = state.join(out, state["id"] == out["id1"]).select("id", (F.col("r") / F.col("out_deg")).alias("p"))
        if cogroup:
            sent = load_and_join(loaded, graph.edges.select("id1", "id2"), "p", "double")
        else:
            sent = graph.edges.join(loaded, graph.edges["id1"] == loaded["id"]).select("id2", "p")
        sent = run.write(sent, "pairs")[0] if jobs > 1 else sent
        gathered = graph.nodes.select("id").join(sent, graph.nodes["id"] == sent["id2"], "left").groupBy("id").agg(F.sum("p").alias("s"))
        state, _ = run.write(gathered.select("id", (F.lit(alpha / n) + (1 - alpha) * F.coalesce("s", F.lit(0.0))).alias("r")), "rank")
    return state


def bfs_generic(graph: GraphTables, source: int, max_depth: int = 6, jobs: int = 2, meter: Meter | None = None) -> DataFrame:
    run = RoundRunner(graph.nodes.sparkSession, meter)
    state = graph.nodes.select("id", F.when(F.col("id") == source, F.lit(0)).cast("int").alias("d"))
    for i in range(1, max_depth + 1):
        run.meter.iterations = i
        sent = graph.edges.join(state.withColumnRenamed("id", "id1"), "id1").select(F.col("id2").alias("to"), "d")
        sent = run.write(sent, "pairs")[0] if jobs > 1 else sent
        gathered = state.join(sent.withColumnRenamed("d", "near"), state["id"] == sent["to"], "left").groupBy("id", "d").agg(F.min("near").alias("near"))
        state, _ = run.write(gathered.select("id", F.coalesce("d", F.when(F.col("near").isNotNull(), F.lit(i))).cast("int").alias("d")), "level")
    return state


def keyword_search_generic(graph: GraphTables, keywords: Sequence[str], rmax: int = 3, text_col: str = "t", jobs: int = 2, meter: Meter | None = None) -> DataFrame:
    run = RoundRunner(graph.nodes.sparkSession, meter)
    words = tokens(F.col(text_col))
    state = graph.nodes.select("id", F.explode(F.array(*(F.when(F.array_contains(words, w.lower()), F.lit(i)) for i, w in enumerate(keywords, 1)))).alias("k")).where("k is not null")
    state = state.select("id", "k", F.lit(0).alias("d"), F.col("id").alias("p"))
    for i in range(1, rmax + 1):
        run.meter.iterations = i
        sent = graph.edges.join(state.withColumnRenamed("id", "id1"), "id1").select(F.col("id2").alias("id"), "k", (F.col("d") + 1).alias("d"), "p")
        sent = state.unionByName(sent)
        sent = run.write(sent, "pairs")[0] if jobs > 1 else sent
        state, _ = run.write(sent.groupBy("id", "k").agg(F.min(F.struct("d", "p")).alias("m")).select("id", "k", "m.d", "m.p"), "nearest")
    wide = state.groupBy("id").agg(
        F.count("*").alias("n"),
        *(F.max(F.when(F.col("k") == i, F.col(c))).alias(f"{c}_{i}") for i in range(1, len(keywords) + 1) for c in ("p", "d")),
    )
    return wide.where(F.col("n") == len(keywords)).drop("n")
