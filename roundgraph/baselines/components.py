"""Competing component methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.joins import pull_join, push_join
from ..plans.rounds import BudgetExceeded, Meter, RoundRunner
from ..tables import GraphTables


def _pairs(graph: GraphTables) -> DataFrame:
    """(v, u): each node's set is itself and its neighbours."""
    own = graph.nodes.select(F.col("id").alias("v"), F.col("id").alias("u"))
    return own.union(graph.edges.select("id1", "id2")).distinct()


def _largest_set(pairs: DataFrame) -> int:
    return int(pairs.groupBy("v").count().agg(F.max("count")).first()[0] or 0)


def hash_to_min(graph: GraphTables, max_iters: int = 60, memory_budget_rows: int | None = None, meter: Meter | None = None) -> DataFrame:
    """(id, p): each node sends its set to the set's minimum and the minimum to every member.

    Sets are rows (v, u), so no task holds one; what grows are the pairs that a round sends.
    """
    run = RoundRunner(graph.nodes.sparkSession, meter)
    state, seen = run.write(_pairs(graph), "sets")
    mark = None

    def iteration(i: int) -> bool:
        nonlocal state, mark
        least = state.groupBy("v").agg(F.min("u").alias("m"))
        sent = state.join(least, "v")
        pairs = sent.select(F.col("m").alias("v"), "u").union(sent.select(F.col("u").alias("v"), F.col("m").alias("u")))
        fresh, seen = run.write(pairs.distinct(), "sets")
        if memory_budget_rows is not None and seen["rows"] > memory_budget_rows:
            raise BudgetExceeded(f"hash to min: {seen['rows']} pairs in round {i}")
        now = (seen["rows"], fresh.agg(F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first()[0])
        state, done = fresh, now == mark
        mark = now
        return done

    run.until(iteration, max_iters)
    return state.groupBy(F.col("v").alias("id")).agg(F.min("u").alias("p"))


def hash_greater_to_min(graph: GraphTables, max_iters: int | None = None, memory_budget_rows: int | None = None, meter: Meter | None = None) -> DataFrame:
    """(id, p): sets start as the node alone. In two rounds every node adds the minima of its neighbours' sets; in a
    third one it sends its members that are greater than itself, and itself, to its set's minimum, and the minimum
    to each of them and to its smaller members. It ends when no set changes.

    A node counts as sent and told even where it has left its own set: else it forgets its minimum, and sets may settle
    on several labels in one component. Its smaller members are the minima that it had before: untold, they would only
    hear of the new one along the edges, in as many rounds as a path is long.

    A node's whole set is held at once, which is what takes its memory: memory_budget_rows bounds it.
    """
    run = RoundRunner(graph.nodes.sparkSession, meter)
    edges = graph.edges.select("id1", "id2")
    state, _ = run.write(graph.nodes.select(F.col("id").alias("v"), F.col("id").alias("u")), "sets")
    mark = None

    def iteration(i: int) -> bool:
        nonlocal state, mark
        for _ in range(2):
            least = state.groupBy("v").agg(F.min("u").alias("m"))
            heard = edges.join(least, edges["id1"] == least["v"]).select(F.col("id2").alias("v"), F.col("m").alias("u"))
            state, _ = run.write(state.union(heard).distinct(), "sets")
        least = state.groupBy("v").agg(F.min("u").alias("m"))
        members = state.join(least, "v").select("v", "u", "m").union(least.select("v", F.col("v").alias("u"), "m"))
        sent = members.where("u >= v").select(F.col("m").alias("v"), "u").union(members.select(F.col("u").alias("v"), F.col("m").alias("u")))
        state, seen = run.write(sent.distinct(), "sets")
        largest = _largest_set(state)
        run.meter.max_group_rows = max(run.meter.max_group_rows, largest)
        if memory_budget_rows is not None and largest > memory_budget_rows:
            raise BudgetExceeded(f"hash greater to min: a set of {largest} nodes in iteration {i}")
        now = (seen["rows"], state.agg(F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first()[0])
        done, mark = now == mark, now
        return done

    run.until(iteration, max_iters)
    return state.groupBy(F.col("v").alias("id")).agg(F.min("u").alias("p"))


def two_hop_squaring(graph: GraphTables, guard_pairs: int | None = 200_000, meter: Meter | None = None) -> DataFrame:
    """(id, p): the simulation of shared-memory methods that needs all two-hop pairs; it ends beyond guard_pairs, if given."""
    run = RoundRunner(graph.nodes.sparkSession, meter)
    state, seen = run.write(_pairs(graph), "pairs")
    while True:
        run.meter.iterations += 1
        if guard_pairs is not None:
            weight = state.groupBy("u").count().agg(F.sum(F.col("count") * F.col("count"))).first()[0] or 0
            if weight > guard_pairs:
                raise BudgetExceeded(f"two hops: {weight} pairs")
        right = state.select(F.col("v").alias("u"), F.col("u").alias("t"))
        fresh, now = run.write(state.join(right, "u").select("v", F.col("t").alias("u")).distinct(), "pairs")
        state = fresh
        if now["rows"] == seen["rows"]:
            return state.groupBy(F.col("v").alias("id")).agg(F.min("u").alias("p"))
        seen = now


def label_propagation(graph: GraphTables, max_iters: int | None = None, meter: Meter | None = None) -> DataFrame:
    """(id, p): the smallest label moves one hop an iteration."""
    run = RoundRunner(graph.nodes.sparkSession, meter)
    edges = graph.edges.select("id1", "id2")
    state = graph.nodes.select("id", F.col("id").alias("p"))

    def iteration(i: int) -> bool:
        nonlocal state
        sent = push_join(state, edges, "id1", {"q": "V.p"}).df
        found = pull_join(state, sent, "id2", {"m": "min(E.q)"}, keep=("p",)).df
        fresh = found.select("id", F.least("p", "m").alias("p"), (F.col("m") < F.col("p")).alias("moved"))
        state, seen = run.write(fresh, "labels", {"moved": F.col("moved")})
        state = state.select("id", "p")
        return seen["moved"] == 0

    run.until(iteration, max_iters)
    return state
