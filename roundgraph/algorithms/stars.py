"""Forests of parent pointers (id, p): star detection and pointer jumping. These move n rows, never edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.joins import push_join
from ..tables import as_edges


def grandparents(forest: DataFrame) -> DataFrame:
    """(id, p, g): the parent's parent, a push along the pointers seen as edges from parent to child."""
    down = as_edges(forest, "p", "id")
    return push_join(forest, down, "id1", {"g": "V.p"}).df.select(F.col("id2").alias("id"), F.col("id1").alias("p"), "g")


def detect_stars(forest: DataFrame) -> DataFrame:
    """(id, p, s): s is 1 where the node's whole tree is a star (or a single node).

    A node is out if its grandparent isn't its parent, if it is such a node's grandparent, or if its parent
    is out. A node that stays in by the first rule has a root as parent, and whatever node the second rule
    strikes, its root is struck as well: so one look at the parent among the struck roots decides.
    """
    chased = grandparents(forest)
    deep = chased.where("p <> g").select(F.col("g").alias("struck")).distinct()
    told = chased.join(deep, F.col("p") == F.col("struck"), "left")
    return told.select("id", "p", ((F.col("p") == F.col("g")) & F.col("struck").isNull()).cast("int").alias("s"))


def pointer_jump(forest: DataFrame) -> DataFrame:
    """(id, p, moved): every node points to its grandparent; moved where that is another node than before."""
    return grandparents(forest).select("id", F.col("g").alias("p"), (F.col("g") != F.col("p")).alias("moved"))
