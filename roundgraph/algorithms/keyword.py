"""Keyword search over graph text: nodes that reach every keyword within rmax hops."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ids import uniform
from ..operators.joins import pull_join, push_join
from ..plans.rounds import Meter, RoundRunner
from ..tables import GraphTables


def tokens(text):
    """Lower-case runs of letters and digits."""
    return F.filter(F.split(F.lower(text), "[^a-z0-9]+"), lambda t: t != "")


def assign_keywords(nodes: DataFrame, vocabulary: Sequence[str], per_node: int = 2, seed: int = 3) -> DataFrame:
    """nodes with column t: per_node words of the vocabulary, picked by id alone."""
    words = F.array(*(F.lit(w) for w in vocabulary))
    picks = [F.get(words, F.floor(uniform(F.col("id"), seed + i) * len(vocabulary)).cast("int")) for i in range(per_node)]
    return nodes.withColumn("t", F.concat_ws(" ", *picks))


def keyword_search(graph: GraphTables, keywords: Sequence[str], rmax: int = 3, text_col: str = "t", match: str = "token", chain: int = 2, place_edges: bool = False, meter: Meter | None = None) -> DataFrame:
    """(id, p_1, d_1, ..., p_l, d_l): for each keyword the nearest node holding it, ties to the smaller id.

    Only nodes that reach all keywords are answers. A pair (d, p) travels as one bigint, d * 2^48 + p for ids
    below 2^48, so that its minimum is a hash aggregate; larger ids travel as structs. The state is written every
    ``chain`` levels; with place_edges the edges are written once in buckets by their first end.
    """
    run = RoundRunner(graph.nodes.sparkSession, meter)
    edges = graph.edges.select("id1", "id2")
    if place_edges:
        edges = run.place(edges, "id1")
    names = [f"k_{i}" for i in range(1, len(keywords) + 1)]
    largest = graph.nodes.agg(F.max("id"), F.min("id")).first()
    packed = largest[0] is None or (largest[0] < 1 << 48 and largest[1] >= 0)

    def pair(d, p):
        return (d.cast("long") * (1 << 48) + p) if packed else F.struct(d.cast("int").alias("d"), p.alias("p"))

    def farther(k: str):
        return F.col(k) + (1 << 48) if packed else F.when(F.col(k).isNotNull(), F.struct((F.col(f"{k}.d") + 1).alias("d"), F.col(f"{k}.p").alias("p")))

    def holds(word: str):
        if match == "token":
            return F.array_contains(tokens(F.col(text_col)), word.lower())
        return F.contains(F.lower(text_col), F.lit(word.lower()))

    state = graph.nodes.select("id", *(F.when(holds(w), pair(F.lit(0), F.col("id"))).alias(n) for n, w in zip(names, keywords)))
    for i in range(1, rmax + 1):
        run.meter.iterations = i
        active = state.where(" or ".join(f"{n} is not null" for n in names))
        sent = push_join(active.select("id", *(farther(n).alias(n) for n in names)), edges, "id1", {n: f"V.{n}" for n in names}).df
        found = pull_join(state, sent, "id2", {f"near_{n}": f"min(E.{n})" for n in names}, keep=tuple(names)).df
        state = found.select("id", *(F.least(n, f"near_{n}").alias(n) for n in names))
        if i % chain == 0 and i < rmax:
            state, _ = run.write(state, "keywords")
    answers = state.where(" and ".join(f"{n} is not null" for n in names))
    out = [F.col("id")]
    for i, n in enumerate(names, 1):
        if packed:
            out += [F.pmod(F.col(n), F.lit(1 << 48)).cast("long").alias(f"p_{i}"), F.floor(F.col(n) / (1 << 48)).cast("int").alias(f"d_{i}")]
        else:
            out += [F.col(f"{n}.p").alias(f"p_{i}"), F.col(f"{n}.d").alias(f"d_{i}")]
    return answers.select(*out)
