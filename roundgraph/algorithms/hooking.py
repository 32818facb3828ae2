"""Hooking of stars: the root of a star takes a neighbouring tree's node as its parent."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.joins import pull_join, push_join
from ..tables import as_edges


def push_parent(forest: DataFrame, edges: DataFrame) -> DataFrame:
    """Each edge with the parent p1 of its first end."""
    carried = {c: f"E.{c}" for c in edges.columns if c not in ("id1", "id2")}
    return push_join(forest, edges, "id1", {"p1": "V.p", **carried}).df


def best_neighbour_parent(stars: DataFrame, sent: DataFrame, conditional: bool) -> DataFrame:
    """(id, p, m) of the star nodes: the smallest parent across their edges; only other trees' if unconditional.

    The conditional fold reads edge values alone and is aggregated before the nodes come in. The other compares them
    with the node's: its edges are first folded by node and parent, so that a hub meets as many rows as there are
    parents around it.
    """
    if not conditional:
        sent = sent.select("id2", "p1").distinct()
    inside = stars.where("s = 1").select("id", "p")
    fold = "min(E.p1)" if conditional else "min(E.p1) FILTER (WHERE E.p1 <> V.p)"
    return pull_join(inside, sent, "id2", {"m": fold}, keep=("p",)).df


def apply_hook(stars: DataFrame, best: DataFrame, conditional: bool) -> DataFrame:
    """(id, p): each star's root hooked to the best parent that its nodes found, if there is one."""
    up = as_edges(best.where("m is not null"), "id", "p", ("m",))
    found = pull_join(stars, up, "id2", {"m": "min(E.m)"}, keep=("p",)).df
    hooked = F.least("p", "m") if conditional else F.coalesce("m", "p")
    return found.select("id", F.when(F.col("id") == F.col("p"), hooked).otherwise(F.col("p")).alias("p"))


def hook(stars: DataFrame, edges: DataFrame, conditional: bool = True) -> DataFrame:
    return apply_hook(stars, best_neighbour_parent(stars, push_parent(stars, edges), conditional), conditional)
