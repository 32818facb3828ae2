"""Hooking and jumping in one step, on edges between the parents of their ends.

An edge between the parents of two nodes joins the same trees as the edge between the nodes, and a star's nodes
all have its root as parent. So the smallest parent that any node of a star sees across its edges is a fold by the
star's root of the edges alone; hubs collapse in partial aggregation, and neither a push nor a second pull is
needed. Equal edges become one, and edges inside a tree none.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.rounds import RoundRunner
from .stars import grandparents, pointer_jump

#: Pointer jumps of an iteration beyond the one that goes with the hooking. They move nodes, not edges, of which
#: fewer are left the flatter the trees are; a constant number keeps the rounds logarithmic.
JUMPS, FOREST_JUMPS = 2, 4


def contract(edges: DataFrame, forest: DataFrame, *carried: str) -> DataFrame:
    """The edges, stored once with id1 < id2, between the parents of their ends, where those differ; of equal ones
    the least carried value."""
    ends = edges.join(forest.select(F.col("id").alias("id1"), F.col("p").alias("a")), "id1")
    ends = ends.join(forest.select(F.col("id").alias("id2"), F.col("p").alias("b")), "id2")
    kept = ends.where("a <> b").select(F.least("a", "b").alias("id1"), F.greatest("a", "b").alias("id2"), *carried)
    if not carried:
        return kept.distinct()
    return kept.groupBy("id1", "id2").agg(*(F.min(c).alias(c) for c in carried))


def either_way(edges: DataFrame, *carried: str) -> DataFrame:
    """(id, other, carried...): each edge seen from both of its ends."""
    ends = (("id1", "id2"), ("id2", "id1"))
    one, two = (edges.select(F.col(a).alias("id"), F.col(b).alias("other"), *carried) for a, b in ends)
    return one.union(two)


def flattened(run: RoundRunner, forest: DataFrame, jumps: int) -> tuple[DataFrame, bool]:
    """The forest after at most so many more pointer jumps, each of which halves its depth, and whether all of its
    trees are known to be stars."""
    for _ in range(jumps):
        forest, seen = run.write(pointer_jump(forest), "flatten", {"moved": F.col("moved")})
        forest = forest.select("id", "p")
        if not seen["moved"]:
            return forest, True
    return forest, False


def star_roots(chased: DataFrame) -> DataFrame:
    """(id) of the roots of stars: roots without grandchildren."""
    deep = chased.where("p <> g").select(F.col("g").alias("id")).distinct()
    return chased.where("id = p").select("id").join(deep, "id", "left_anti")


def star_hooks(forest: DataFrame, best: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The forest with grandparents, and (id, m): the new parent m of the star roots that hook.

    best holds (id, m), the smallest parent across the edges. A star hooks to a smaller one. Of the others those stay
    stars to which none hooked, and two of those are never neighbours, as the larger would have hooked to the
    smaller: each hooks to whatever its edges lead to.
    """
    chased = grandparents(forest)
    own = best.join(star_roots(chased), "id").select("id", "m", (F.col("m") < F.col("id")).alias("down"))
    chosen = own.where("down").select(F.col("m").alias("id")).distinct().withColumn("chosen", F.lit(True))
    return chased, own.join(chosen, "id", "left").where("down or chosen is null").select("id", "m")


def advance(chased: DataFrame, hooks: DataFrame) -> DataFrame:
    """(id, p, moved): every node under the new parent (hooks: id, up) of its parent if that hooked, and else under
    its grandparent. A root that hooks is its own parent, so its children come to stand beside it."""
    up = hooks.select(F.col("id").alias("p"), "up")
    moved = F.coalesce("up", "g")
    return chased.join(up, "p", "left").select("id", moved.alias("p"), (moved != F.col("p")).alias("moved"))
