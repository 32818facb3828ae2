"""Graph methods on hand-made and random graphs against sequential ones."""

import random

import pytest
from pyspark.sql import functions as F

from roundgraph.algorithms.components import components, init_forest
from roundgraph.algorithms.distance import bfs
from roundgraph.algorithms.forest import assign_weights, break_two_cycles, spanning_forest
from roundgraph.algorithms.keyword import keyword_search
from roundgraph.algorithms.rank import pagerank
from roundgraph.algorithms.stars import detect_stars
from roundgraph.baselines.components import hash_greater_to_min, hash_to_min, label_propagation, two_hop_squaring
from roundgraph.baselines.forests import msf_multi_round, msf_one_round
from roundgraph.baselines.local import local_components, local_msf
from roundgraph.costs import classes
from roundgraph.functions import folds
from roundgraph.functions.user import registered_fold
from roundgraph.operators.joins import pull_join, push_join
from roundgraph.operators.sql import graph_sql
from roundgraph.plans.rounds import BudgetExceeded, Meter
from roundgraph.tables import GraphTables, InvalidGraph, symmetrize, validate


@pytest.fixture(scope="module")
def make(spark):
    def graph(nodes, edges, directed=False):
        n = spark.createDataFrame([(i,) for i in nodes], "id long")
        e = spark.createDataFrame([(a, b, float(w)) for a, b, w in ((*x, 1.0)[:3] for x in edges)], "id1 long, id2 long, w double")
        return GraphTables(n, e if directed else symmetrize(e), directed)

    return graph


def labels(df):
    return {r.id: r.p for r in df.collect()}


def forest_of(df):
    return sorted((r.id1, r.id2, r.w) for r in df.collect())


def random_union(seed, parts=120):
    """Many small random graphs side by side: one run tests them all."""
    rng, nodes, edges, at = random.Random(seed), [], {}, 0
    for _ in range(parts):
        ids = rng.sample(range(at, at + 30), rng.randint(1, 13))
        at += 30
        nodes += ids
        for _ in range(rng.randint(0, 2 * len(ids))):
            a, b = rng.choice(ids), rng.choice(ids)
            edges[min(a, b), max(a, b)] = rng.randint(-3, 9)
    return nodes, [(a, b, w) for (a, b), w in edges.items()]


CYCLE_TRAP = ([1, 2, 3, 4, 5, 6], [(4, 5), (4, 6), (2, 5), (3, 6)])


@pytest.mark.parametrize("method", [components, hash_to_min, hash_greater_to_min, label_propagation, lambda g: components(g, prune_internal_edges=False)])
def test_components_of_random_graphs(make, method):
    nodes, edges = random_union(1, 60 if method is not components else 150)
    nodes, edges = nodes + [n + 100_000 for n in CYCLE_TRAP[0]], edges + [(a + 100_000, b + 100_000, 1) for a, b in CYCLE_TRAP[1]]
    assert labels(method(make(nodes, edges))) == local_components(nodes, [e[:2] for e in edges])


def test_greater_to_min_keeps_its_minima(make):
    """Nodes whose sets hold smaller ones alone still tell their minimum, and the minima before hear of it."""
    edges = [(6, 4), (5, 4), (2, 6), (3, 5), (1, 3)]
    assert labels(hash_greater_to_min(make(range(1, 7), edges))) == {i: 1 for i in range(1, 7)}
    order, meter = random.Random(1).sample(range(200), 200), Meter()
    assert set(labels(hash_greater_to_min(make(order, list(zip(order, order[1:]))), meter=meter)).values()) == {0}
    assert meter.iterations <= 16


def test_components_special_cases(make):
    assert labels(components(make([3, 1, 2], []))) == {1: 1, 2: 2, 3: 3}
    assert labels(components(make([1, 2, 3], [(1, 1), (1, 2), (2, 1), (1, 2)]))) == {1: 1, 2: 1, 3: 3}
    assert labels(components(make(range(51), [(50, i) for i in range(50)]))) == {i: 0 for i in range(51)}
    assert labels(two_hop_squaring(make(range(6), [(0, 1), (1, 2), (4, 5)]))) == {0: 0, 1: 0, 2: 0, 3: 3, 4: 4, 5: 4}


def test_components_rounds_are_logarithmic(make):
    order = list(range(300))
    random.Random(5).shuffle(order)
    for pruned in (True, False):
        meter = Meter()
        found = labels(components(make(order, list(zip(order, order[1:]))), prune_internal_edges=pruned, meter=meter))
        assert set(found.values()) == {0} and meter.iterations <= 2 * 9 + 4


def test_roots_may_lie_above(make):
    nodes, edges = random_union(3, 60)
    g = make(nodes, edges)
    roots, least = labels(components(g, label="root")), labels(components(g))
    assert len(set(roots.values())) == len(set(least.values()))
    assert all((roots[a] == roots[b]) == (least[a] == least[b]) for a in nodes[:40] for b in nodes[:40])


def test_first_forest_has_no_lone_roots(make):
    forest = labels(init_forest(make(*CYCLE_TRAP)))
    assert all(n != p or any(q == n for m, q in forest.items() if m != n) for n, p in forest.items() if n != 1)


def test_stars_by_brute_force(spark):
    rng, parent = random.Random(7), {}
    for root in range(0, 400, 20):
        known = [root]
        parent[root] = root
        for n in range(root + 1, root + rng.randint(1, 8)):
            parent[n] = rng.choice(known if rng.random() < 0.3 else [root])
            known.append(n)
    root_of = lambda n: n if parent[n] == n else root_of(parent[n])
    deep = {root_of(n) for n in parent if parent[parent[n]] != parent[n]}
    found = detect_stars(spark.createDataFrame(list(parent.items()), "id long, p long"))
    assert {r.id: r.s for r in found.collect()} == {n: int(root_of(n) not in deep) for n in parent}


def test_two_cycles_break(spark):
    found = labels(break_two_cycles(spark.createDataFrame([(1, 2), (2, 1), (3, 1), (4, 4)], "id long, p long")))
    assert found == {1: 1, 2: 1, 3: 1, 4: 4}


@pytest.mark.parametrize("method", [spanning_forest, lambda g: spanning_forest(g, prune_internal_edges=False), lambda g: msf_one_round(g, 3), lambda g: msf_multi_round(g, 0.05)])
def test_forests_of_random_graphs(make, method):
    nodes, edges = random_union(2, 150 if method is spanning_forest else 50)
    assert forest_of(method(make(nodes, edges))) == sorted(local_msf(edges))


def test_forest_special_cases(make):
    assert forest_of(spanning_forest(make([1, 2, 3, 4], [(1, 2, 1), (2, 3, 5), (3, 4, 1)]))) == [(1, 2, 1.0), (2, 3, 5.0), (3, 4, 1.0)]
    assert forest_of(spanning_forest(make([1, 2], []))) == []
    k6 = [(a, b, 1) for a in range(1, 7) for b in range(a + 1, 7)]
    assert forest_of(spanning_forest(make(range(1, 7), k6))) == [(1, b, 1.0) for b in range(2, 7)]
    assert forest_of(spanning_forest(make([1, 2, 3], [(1, 2, 0), (2, 3, -4), (1, 3, -1)]))) == [(1, 3, -1.0), (2, 3, -4.0)]


def test_weights_are_symmetric(make):
    g = make(range(5), [(0, 1), (1, 2), (3, 4)])
    for dist in ("uniform", "exp", "int", "const"):
        rows = {(r.id1, r.id2): r.w for r in assign_weights(g.edges.drop("w"), dist).collect()}
        assert all(rows[a, b] == rows[b, a] for a, b in rows)


def test_budgets(make):
    g = make(range(12), [(a, b, a + b) for a in range(12) for b in range(a + 1, 12)])
    for run in (lambda: msf_one_round(g, 2, memory_budget_rows=10), lambda: hash_greater_to_min(g, memory_budget_rows=3), lambda: two_hop_squaring(g, guard_pairs=5), lambda: hash_to_min(g, memory_budget_rows=5)):
        with pytest.raises(BudgetExceeded):
            run().count()


def test_rank(make):
    flat = {r.id: r.r for r in pagerank(make(range(5), []), 3).collect()}
    assert all(abs(r - 0.15 / 5) < 1e-12 for r in flat.values())
    g = make([1, 2, 3], [(1, 2), (2, 3)], directed=True)
    got = {r.id: r.r for r in pagerank(g, 2).collect()}
    first = {1: 0.05, 2: 0.05 + 0.85 / 3, 3: 0.05 + 0.85 / 3}
    assert got == pytest.approx({1: 0.05, 2: 0.05 + 0.85 * first[1], 3: 0.05 + 0.85 * first[2]})
    even = pagerank(g, 5, redistribute_dangling=True).agg(F.sum("r")).first()[0]
    assert even == pytest.approx(1.0)


def test_distance(make):
    g = make(range(8), [(0, 1), (1, 2), (2, 3), (5, 6)])
    expected = {0: 0, 1: 1, 2: 2, 3: 3, 4: None, 5: None, 6: None, 7: None}
    for frontier in (True, False):
        assert {r.id: r.d for r in bfs(g, 0, frontier=frontier).collect()} == expected
    assert {r.id: r.d for r in bfs(g, [3, 5], 1).collect()} == {0: None, 1: None, 2: 1, 3: 0, 4: None, 5: 0, 6: 1, 7: None}


@pytest.mark.parametrize("shift", [0, 1 << 50])
def test_keyword_search(spark, make, shift):
    base = make([i + shift for i in range(6)], [(a + shift, b + shift) for a, b in [(0, 1), (1, 2), (2, 3), (4, 5)]])
    texts = spark.createDataFrame([(0 + shift, "Red car"), (2 + shift, "red"), (3 + shift, "blue-car"), (4 + shift, "bluered")], "id long, t string")
    g = GraphTables(base.nodes.join(texts, "id", "left"), base.edges)
    got = {r.id - shift: (r.p_1 - shift, r.d_1, r.p_2 - shift, r.d_2) for r in keyword_search(g, ["red", "car"], 1).collect()}
    assert got == {0: (0, 0, 0, 0), 1: (0, 1, 0, 1), 2: (2, 0, 3, 1), 3: (2, 1, 3, 0)}
    assert keyword_search(g, ["red", "green"], 3).count() == 0
    assert {r.id - shift for r in keyword_search(g, ["red"], 0, match="substring").collect()} == {0, 2, 4}


def test_operators(spark, make):
    g = make([1, 2, 3, 4], [(1, 2), (1, 3)])
    pushed = push_join(g.nodes, g.edges, "id1", {"x": "V.id * 10"}, where="V.id = 1", count={"far": "id2 > 2", "none": "id2 > 99"})
    assert pushed.counters == {"far": 1, "none": 0}
    assert push_join(g.nodes.where("false"), g.edges, count={"n": "true"}).counters == {"n": 0}
    pulled = pull_join(g.nodes, g.edges, "id1", {"lo": "min(E.id2)", "n": "count(*)"}).df
    assert sorted(tuple(r) for r in pulled.collect()) == [(1, 2, 2), (2, 1, 1), (3, 1, 1), (4, None, 0)]
    with pytest.raises(folds.NotDecomposable):
        pull_join(g.nodes, g.edges, "id1", {"m": "median(E.id2)"})
    with pytest.raises(ValueError):
        graph_sql("SELECT x FROM v JOIN e", v=g.nodes, e=g.edges)


def test_plans_agree(make):
    nodes, edges = random_union(9, 30)
    g = make(nodes, edges)
    aggs = {"lo": "min(E.id2)", "n": "count(*)"}
    results = [sorted(map(str, pull_join(g.nodes, g.edges, "id1", aggs, plan=p).df.collect())) for p in ("eager", "join_fold", "union_tag", "tagged_scan")]
    assert results[0] == results[1] == results[2] == results[3]


def test_folds_split(spark):
    rows = spark.createDataFrame([(i % 3, float(i * i % 17)) for i in range(200)], "k long, x double")
    got = {r.k: r.x for r in registered_fold(rows, "k", "x", folds.REGISTERED["mean"]).collect()}
    assert got == pytest.approx({r.k: r.m for r in rows.groupBy("k").agg(F.avg("x").alias("m")).collect()})


def test_validation(spark, make):
    edges = spark.createDataFrame([(1, 2, 1.0)], "id1 long, id2 long, w double")
    for nodes in ([(1,), (1,)], [(1,), (None,)]):
        with pytest.raises(InvalidGraph):
            validate(GraphTables(spark.createDataFrame(nodes, "id long"), edges))
    good = spark.createDataFrame([(1,), (2,)], "id long")
    with pytest.raises(InvalidGraph):
        validate(GraphTables(good, edges.withColumn("w", F.lit(None).cast("double"))))
    with pytest.raises(InvalidGraph):
        GraphTables(good, edges.drop("id2"))
    assert validate(GraphTables(good, edges))


def test_hub(spark):
    """A hub of 100,000 neighbours: the salted fold gives what the plain one gives."""
    edges = spark.range(100_000).select(F.lit(-1).cast("long").alias("k"), F.col("id").cast("double").alias("x"))
    assert registered_fold(edges, "k", "x", folds.REGISTERED["spread"]).first().x == 99_999.0


def test_cost_classes(make):
    budget = classes.class_budget(1000, 5000, 0.5, 10)
    assert budget["minimal"] == (600.0, 6000.0, 1.0) and budget["scalable"][:2] == (1.0, 6000.0)
    meter = Meter(measure=True)
    g = make(range(40), [(i, i + 1) for i in range(39)])
    components(g, meter=meter).count()
    assert all(classes.check_run(meter, 40, 78).values())
    assert classes.check_run(Meter(), 40, 78)["traffic"] is None
    assert classes.speedup_curve({4: 8.0, 8: 4.0}) == {4: 1.0, 8: 2.0} and classes.scale_curve({20: 2.0, 40: 5.0}) == {20: 1.0, 40: 2.5}


def test_goals(spark, make):
    g = make(range(60), [(i, i + 1) for i in range(0, 58, 2)])
    rows = classes.goal_report(spark, g, (1, 3)).collect()
    assert {r.components for r in rows} == {31} and all(r.iterations <= r.bound for r in rows)
    assert spark.conf.get("spark.sql.shuffle.partitions") == "4"
