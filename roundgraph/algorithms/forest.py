"""Minimum spanning forest in a logarithmic number of rounds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.ids import uniform
from ..operators.joins import pull_join
from ..plans.rounds import Meter, RoundRunner
from ..tables import GraphTables, as_edges
from .contraction import FOREST_JUMPS, advance, contract, either_way, flattened, star_roots
from .hooking import push_parent
from .stars import detect_stars, grandparents, pointer_jump


def assign_weights(edges: DataFrame, dist: str = "uniform") -> DataFrame:
    """edges with a weight that both orientations share: uniform, exp, int (1 to 10, many ties) or const."""
    u = uniform(F.least("id1", "id2"), F.greatest("id1", "id2"))
    kinds = {"uniform": F.round(u, 6), "exp": F.round(-F.log(1 - u), 6), "int": F.floor(u * 10).cast("double") + 1, "const": F.lit(1.0)}
    return edges.withColumn("w", kinds[dist])


def edge_order(w: str = "w", a: str = "id1", b: str = "id2") -> str:
    """The edge as a value: weight, smaller end, larger end; comparing two is the total order of edges."""
    return f"struct({w} as w, least({a}, {b}) as lo, greatest({a}, {b}) as hi)"


def min_incident_edge(graph: GraphTables) -> DataFrame:
    """(id, e, p): each node's lightest edge and that edge's other end; the node itself where there is none."""
    found = pull_join(graph.nodes.select("id"), graph.edges, "id1", {"e": f"min({edge_order('E.w', 'E.id1', 'E.id2')})"}).df
    other = F.when(F.col("e").isNull(), F.col("id")).when(F.col("e.lo") == F.col("id"), F.col("e.hi")).otherwise(F.col("e.lo"))
    return found.select("id", "e", other.alias("p"))


def break_two_cycles(forest: DataFrame) -> DataFrame:
    """(id, p): of two nodes that point to each other the smaller becomes a root."""
    up = forest.select(F.col("id").alias("q"), F.col("p").alias("g"))
    chased = forest.join(up, forest["p"] == up["q"])
    cycle = (F.col("g") == F.col("id")) & (F.col("id") < F.col("p"))
    return chased.select("id", F.when(cycle, F.col("id")).otherwise(F.col("p")).alias("p"))


def hook_min_edge(stars: DataFrame, edges: DataFrame) -> DataFrame:
    """(id, p, e): each star's root hooked across the lightest edge that leaves the star; e is null elsewhere."""
    sent = push_parent(stars, edges)
    inside = stars.where("s = 1").select("id", "p")
    # folded by node and parent first: a hub meets as many rows as there are parents around it
    light = sent.groupBy("id2", "p1").agg(F.min(F.expr(edge_order("w", "id1", "id2"))).alias("e"))
    best = pull_join(inside, light, "id2", {"b": "min(struct(E.e as e, E.p1 as p1)) FILTER (WHERE E.p1 <> V.p)"}, keep=("p",)).df
    up = as_edges(best.where("b is not null"), "id", "p", ("b",))
    root = pull_join(stars.select("id", "p"), up, "id2", {"b": "min(E.b)"}, keep=("p",)).df
    return root.select("id", F.coalesce("b.p1", "p").alias("p"), F.col("b.e").alias("e"))


def flat(e: Column | str = "e") -> list[Column]:
    return [F.col(f"{e}.lo").alias("id1"), F.col(f"{e}.hi").alias("id2"), F.col(f"{e}.w").alias("w")]


def spanning_forest(graph: GraphTables, weight: str = "w", prune_internal_edges: bool = True, meter: Meter | None = None) -> DataFrame:
    """(id1, id2, w), id1 < id2: the forest's edges, unique as the edge order is total.

    Every star hooks across its lightest leaving edge; two stars that chose the same edge make a two-cycle,
    which is broken at once. With prune_internal_edges, edges stand between the parents of their ends, of those
    between two parents only the lightest is kept and those inside a tree are dropped; a star's lightest edge is
    then a fold of the edges alone. It ends when no edge is left. Without it the edges stay as they are; it ends
    when no pointer moved and the hooking before found no edge: only the first test could otherwise come too early,
    while all trees are stars.
    """
    run = RoundRunner(graph.nodes.sparkSession, meter)
    edges = graph.edges.select("id1", "id2", F.col(weight).alias("w")).where("id1 <> id2")
    nodes = graph.nodes.select("id")
    return _contracting(run, edges) if prune_internal_edges else _printed(run, nodes, edges)


def _contracting(run: RoundRunner, edges: DataFrame) -> DataFrame:
    """Edges are numbered once in their order, so that every fold is a least number and a hash aggregate.

    Once all trees are stars, their roots are all that the contracted edges name, and the others are left behind.
    """
    lightest = edges.where("id1 < id2").groupBy("id1", "id2").agg(F.min("w").alias("w"))
    numbered = lightest.orderBy("w", "id1", "id2").withColumn("e", F.monotonically_increasing_id())
    whole, left = run.write(numbered, "numbered", keep=True)
    edges, forest = whole.select("id1", "id2", "e"), None

    def iteration(i: int) -> bool:
        nonlocal forest, edges, left
        if not left["rows"]:
            return True
        best = either_way(edges, "e").groupBy("id").agg(F.min_by("other", "e").alias("up"), F.min("e").alias("e"))
        chased = None if forest is None else grandparents(forest)
        own = best if chased is None else best.join(star_roots(chased), "id").select("id", "up", "e")
        hooks, found = run.write(own, "hooks", keep=True)
        if found["rows"]:
            run.keep(hooks.select("e"), "taken")
        mates = hooks.select(F.col("id").alias("up"), F.col("up").alias("mate"))
        two_cycle = F.coalesce((F.col("mate") == F.col("id")) & (F.col("id") < F.col("up")), F.lit(False))
        met = hooks.join(mates, "up", "left")
        if chased is None:
            stepped = met.select("id", F.when(two_cycle, F.col("id")).otherwise(F.col("up")).alias("p"))
        else:
            stepped = advance(chased, met.where(~two_cycle).select("id", "up")).select("id", "p")
        forest, _ = run.write(stepped, "jump")
        forest, flat = flattened(run, forest, FOREST_JUMPS)
        edges, left = run.write(contract(edges, forest, "e"), "edges")
        if flat:
            forest = None
        return left["rows"] == 0

    run.until(iteration)
    return whole.join(run.kept_rows("taken", "e long").distinct(), "e").select("id1", "id2", "w")


def _printed(run: RoundRunner, nodes: DataFrame, edges: DataFrame) -> DataFrame:
    first, seen = run.write(min_incident_edge(GraphTables(nodes, edges)), "lightest", {"found": F.col("e").isNotNull()}, keep=True)
    run.keep(first.where("e is not null").select(*flat()), "taken")
    forest, hooked = first.select("id", "p"), seen["found"]

    def iteration(i: int) -> bool:
        nonlocal forest, hooked
        jumped, counts = run.write(pointer_jump(break_two_cycles(forest)), "jump", {"moved": F.col("moved")})
        if counts["moved"] == 0 and hooked == 0:
            return True
        fresh, counts = run.write(hook_min_edge(detect_stars(jumped.select("id", "p")), edges), "hook", {"hooked": F.col("e").isNotNull()}, keep=True)
        hooked = counts["hooked"]
        run.keep(fresh.where("e is not null").select(*flat()), "taken")
        forest = fresh.select("id", "p")
        return False

    run.until(iteration)
    return run.kept_rows("taken", "id1 long, id2 long, w double").distinct()
