"""Connected components in a logarithmic number of rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.joins import pull_join
from ..plans.rounds import Meter, RoundRunner
from ..tables import GraphTables, as_edges
from .contraction import JUMPS, advance, contract, either_way, flattened, star_hooks
from .hooking import hook
from .stars import detect_stars, pointer_jump


def init_forest(graph: GraphTables) -> DataFrame:
    """(id, p): each node under its smallest neighbour, if smaller; then single nodes that have neighbours,
    which no neighbour chose and whose neighbours are all larger, under their smallest one.

    Children are counted without the node itself; without the last step pointer cycles can arise later.
    """
    least = pull_join(graph.nodes, graph.edges, "id1", {"m": "min(E.id2)"}, edge_filter="E.id1 <> E.id2").df
    chosen = least.select("id", "m", F.least("id", "m").alias("p"))
    up = as_edges(chosen.where("id <> p"))
    counted = pull_join(chosen, up, "id2", {"children": "count(*)"}, keep=("p", "m")).df
    single = (F.col("id") == F.col("p")) & (F.col("children") == 0) & F.col("m").isNotNull()
    return counted.select("id", F.when(single, F.col("m")).otherwise(F.col("p")).alias("p"))


def min_label(forest: DataFrame) -> DataFrame:
    """(id, p): the root of each isolated star replaced by the star's smallest id."""
    least = forest.groupBy("p").agg(F.min("id").alias("m"))
    return forest.join(least, "p").select("id", F.col("m").alias("p"))


def components(graph: GraphTables, label: str = "min", max_iters: int | None = None, prune_internal_edges: bool = True, meter: Meter | None = None) -> DataFrame:
    """(id, p) of every node, p naming its component: its smallest id, or with label="root" the tree's root.

    Each iteration hooks stars to smaller neighbouring parents, then the stars left to any neighbouring
    tree, and halves the depth by a pointer jump; it ends when no pointer moves.

    With prune_internal_edges, edges are kept between the parents of their ends, once each, and edges inside one
    tree are dropped; both hooks then come from one fold of the edges, without a join before it. A few more pointer
    jumps flatten the trees before the edges are moved. Once no edges are left, only jumps remain to be made. Without it the edges stay as
    they are and each hook is a push and two pulls with tables written between.
    """
    run = RoundRunner(graph.nodes.sparkSession, meter)
    edges = graph.edges.select("id1", "id2").where("id1 <> id2")
    forest, _ = run.write(init_forest(GraphTables(graph.nodes.select("id"), edges)), "init")
    settle = _contracting if prune_internal_edges else _printed
    forest = settle(run, forest, edges, max_iters)
    return min_label(forest) if label == "min" else forest


def _printed(run: RoundRunner, forest: DataFrame, edges: DataFrame, max_iters: int | None) -> DataFrame:
    def iteration(i: int) -> bool:
        nonlocal forest
        first, _ = run.write(hook(detect_stars(forest), edges, True), "hook")
        rest, _ = run.write(hook(detect_stars(first), edges, False), "hook_rest")
        forest, seen = run.write(pointer_jump(rest), "jump", {"moved": F.col("moved")})
        forest = forest.select("id", "p")
        return seen["moved"] == 0

    run.until(iteration, max_iters)
    return forest


def _contracting(run: RoundRunner, forest: DataFrame, edges: DataFrame, max_iters: int | None) -> DataFrame:
    forest, _ = flattened(run, forest, JUMPS)
    edges, left = run.write(contract(edges.where("id1 < id2"), forest), "edges")

    def iteration(i: int) -> bool:
        nonlocal forest, edges, left
        if left["rows"]:
            best = either_way(edges).groupBy("id").agg(F.min("other").alias("m"))
            chased, hooks = star_hooks(forest, best)
            stepped = advance(chased, hooks.select("id", F.col("m").alias("up")))
        else:
            stepped = pointer_jump(forest)
        forest, seen = run.write(stepped, "jump", {"moved": F.col("moved")})
        forest = forest.select("id", "p")
        if left["rows"] and seen["moved"]:
            forest, _ = flattened(run, forest, JUMPS)
            edges, left = run.write(contract(edges, forest), "edges")
        return seen["moved"] == 0

    run.until(iteration, max_iters)
    return forest
