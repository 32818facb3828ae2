"""The stated facts of the two worked examples, on graphs of our own that have the edges they name."""

from roundgraph.algorithms.components import components, init_forest
from roundgraph.algorithms.forest import break_two_cycles, hook_min_edge, min_incident_edge, spanning_forest
from roundgraph.algorithms.hooking import hook
from roundgraph.algorithms.stars import detect_stars, grandparents, pointer_jump
from roundgraph.baselines.local import local_components, local_msf
from roundgraph.tables import GraphTables, symmetrize

EDGES = [(3, 4), (4, 11), (1, 10), (1, 13), (1, 12), (9, 12), (10, 17), (16, 17), (2, 19), (17, 19), (5, 15), (7, 18), (15, 18)]
WEIGHTED = [(2, 13, 7), (4, 6, 1), (6, 8, 2), (8, 12, 10), (9, 12, 3), (9, 15, 4), (15, 16, 13), (7, 16, 5), (7, 18, 6), (9, 18, 14), (2, 5, 14), (7, 10, 15), (5, 13, 16), (10, 15, 8)]


def parents(df):
    return {r.id: r.p for r in df.collect()}


def make(spark, edges):
    nodes = sorted({n for e in edges for n in e[:2]})
    e = spark.createDataFrame([(*x[:2], float(x[2]) if len(x) > 2 else 1.0) for x in edges], "id1 long, id2 long, w double")
    return GraphTables(spark.createDataFrame([(n,) for n in nodes], "id long"), symmetrize(e))


def test_components_example(spark):
    g = make(spark, EDGES)
    edges = g.edges.select("id1", "id2")
    first = init_forest(g)
    p = parents(first)
    # 10 is the smallest neighbour of 17, 2 has none that is smaller, the lone roots 9 and 16 go to 12 and 17
    assert (p[17], p[2], p[9], p[16]) == (10, 2, 12, 17)
    chased = {r.id: (r.p, r.g) for r in grandparents(first).collect()}
    assert chased[11] == (4, 3)
    stars = detect_stars(first)
    inside = {r.id for r in stars.collect() if r.s}
    # 1 and 3 are struck by deeper nodes; 10, 13 and 4 by their parents; the stars left are those of 2, 5 and 7
    assert not inside & {11, 1, 3, 10, 13, 4}
    assert {p[n] for n in inside} == {2, 5, 7}
    once = hook(stars, edges, True)
    assert parents(once)[7] == 5 and parents(once)[5] == 5
    again = detect_stars(once)
    assert {r.p for r in again.collect() if r.s} == {2}
    twice = hook(again, edges, False)
    assert parents(twice)[2] == 10 and not any(r.s for r in detect_stars(twice).collect())
    jumped = detect_stars(pointer_jump(twice).select("id", "p")).collect()
    assert {r.p for r in jumped if r.s} == {3, 5}
    expected = local_components(p, EDGES)
    for pruned in (True, False):
        assert parents(components(g, prune_internal_edges=pruned)) == expected


def test_forest_example(spark):
    g = make(spark, WEIGHTED)
    chosen = min_incident_edge(g)
    found = {r.id: (r.p, r.e.w) for r in chosen.collect()}
    # 2 and 13 choose the same edge, and so do 4 and 6; all chosen edges belong to the forest
    assert found[2] == (13, 7.0) and found[13] == (2, 7.0) and (found[4][0], found[6][0]) == (6, 4)
    msf = sorted(local_msf(WEIGHTED))
    assert {(min(n, q), max(n, q), w) for n, (q, w) in found.items()} <= set(msf)
    broken = break_two_cycles(chosen.select("id", "p"))
    p = parents(broken)
    assert p[4] == 4 and p[6] == 4 and p[8] == 6 and all(p[p[n]] != n or p[n] == n for n in p)
    jumped = pointer_jump(broken).select("id", "p")
    assert parents(jumped)[8] == 4
    stars = detect_stars(jumped)
    roots = {r.p for r in stars.collect() if r.s}
    assert {4, 7} <= roots
    hooked = {r.id: (r.p, r.e and tuple(r.e)) for r in hook_min_edge(stars, g.edges).collect()}
    # the stars of 4 and 7 both come under 9, by the edges 8-12 and 15-16, the lightest that leave them
    assert hooked[4] == (9, (10.0, 8, 12)) and hooked[7] == (9, (13.0, 15, 16))
    for pruned in (True, False):
        assert sorted((r.id1, r.id2, r.w) for r in spanning_forest(g, prune_internal_edges=pruned).collect()) == msf
