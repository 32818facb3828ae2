"""Every plan of a pull join gives the same result, whatever it folds, filters and keeps."""

import itertools

import pytest
from pyspark.sql import functions as F

from roundgraph.functions.folds import NotDecomposable, assert_decomposable, filtered
from roundgraph.operators.joins import pull_join
from roundgraph.operators.scan import tagged_push
from roundgraph.plans.planner import PLANS

NODES = [(i, i / 4, f"n{i}") for i in range(6)]
EDGES = [(0, 1, 0.5, 3), (1, 0, 0.5, 3), (0, 2, 0.25, None), (2, 0, 0.25, 7), (3, 3, 1.75, 1), (0, 1, 2.5, 9), (9, 0, 1.0, 2), (0, 9, 1.0, 2)]


@pytest.fixture(scope="module")
def graph(spark):
    return spark.createDataFrame(NODES, "id long, x double, name string"), spark.createDataFrame(EDGES, "id1 long, id2 long, w double, k int")


FOLDS = [{"c": "count(*)"}, {"lo": "min(E.id1)", "hi": "max(E.id2)"}, {"s": "sum(E.w)", "n": "count(E.k)"}, {"t": "sum(E.k)", "m": "min(E.k)"}]
CASES = list(itertools.product(("id1", "id2"), FOLDS, (None, "E.w < 1", "E.id2 % 2 = 1"), (None, "id > 0"), ((), ("x", "name"))))[::3]


def brute(on, aggs, edge_filter, having, keep):
    passes = {None: lambda e: True, "E.w < 1": lambda e: e[2] < 1, "E.id2 % 2 = 1": lambda e: e[1] % 2 == 1}[edge_filter]
    out = []
    for node in NODES:
        if having and not node[0] > 0:
            continue
        own = [e for e in EDGES if e[0 if on == "id1" else 1] == node[0] and passes(e)]
        row = [node[0], *((node[1], node[2]) if keep else ())]
        for fold in aggs.values():
            kind, _, what = fold[:-1].partition("(")
            values = own if what == "*" else [v for e in own if (v := e[("id1", "id2", "w", "k").index(what[2:])]) is not None]
            row.append(len(values) if kind == "count" else ({"min": min, "max": max, "sum": sum}[kind](values) if values else None))
        out.append(tuple(row))
    return sorted(out)


@pytest.mark.parametrize("plan", PLANS)
def test_plans_agree_with_brute_force(graph, plan):
    nodes, edges = graph
    for on, aggs, edge_filter, having, keep in CASES:
        found = pull_join(nodes, edges, on, aggs, keep, edge_filter, having, plan=plan).df
        assert found.columns == ["id", *keep, *aggs]
        assert sorted(map(tuple, found.collect())) == brute(on, aggs, edge_filter, having, keep), (plan, on, aggs, edge_filter, having, keep)


def test_plans_raise_on_what_they_cannot_do(graph):
    nodes, edges = graph
    for plan in ("union_tag", "tagged_scan"):
        with pytest.raises(ValueError):
            pull_join(nodes, edges, "id1", {"m": "min(E.w) FILTER (WHERE E.w > V.x)"}, plan=plan)
        with pytest.raises(ValueError):
            pull_join(nodes, edges, "id1", {"m": "count(*)"}, edge_filter="E.w > V.x", plan=plan)
    with pytest.raises(ValueError):
        pull_join(nodes, edges, "id1", {"m": "max(E.w) - min(E.w)"}, plan="tagged_scan")


def test_mixed_folds_keep_nodes_without_edges(graph):
    nodes, edges = graph
    found = pull_join(nodes, edges, "id1", {"c": "count(*)", "m": "min(E.w) FILTER (WHERE E.w > V.x)"}, keep=("name",), edge_filter="E.id2 <> V.id").df
    assert sorted(map(tuple, found.collect())) == [(0, "n0", 4, 0.25), (1, "n1", 1, 0.5), (2, "n2", 1, None), (3, "n3", 0, None), (4, "n4", 0, None), (5, "n5", 0, None)]
    columns = pull_join(nodes, edges, "id1", {"m": F.min(F.when(F.col("E.w") > F.col("V.x"), F.col("E.w")))}, plan="join_fold").df
    assert dict(map(tuple, columns.collect())) == {0: 0.25, 1: 0.5, 2: None, 3: 1.75, 4: None, 5: None}


def test_scan_carries_any_type(graph):
    nodes, edges = graph
    found = tagged_push(nodes, edges, "id2", "x")
    assert sorted(map(tuple, found.collect())) == sorted((a, b, b / 4) for a, b, *_ in EDGES if b < 6)
    assert tagged_push(nodes, edges, "id1", "name").dtypes[2] == ("name", "string")


@pytest.mark.parametrize("fold", ["max(E.w) - percentile_approx(E.w, 0.5)", "percentile(w, 0.5)", "collect_list(w)", "count(DISTINCT w)", "E.w + 1", "first_value(w)", "nobody_knows(w)"])
def test_holistic_folds_are_turned_down(spark, fold):
    with pytest.raises(NotDecomposable):
        assert_decomposable(fold)


def test_holistic_columns_are_turned_down(spark):
    for fold in (F.percentile_approx("w", 0.5), F.max("w") - F.median("w"), F.collect_set("w"), F.count_distinct("w"), F.approx_count_distinct("w")):
        with pytest.raises(NotDecomposable):
            assert_decomposable(fold)
    for fold in (F.max("w") - F.min("w"), F.sum(F.coalesce("w", F.lit(0))), F.count("*")):
        assert assert_decomposable(fold) is fold
    assert assert_decomposable("round(sum(E.w) / count(*), 2) + abs(min(E.w))")


def test_filters_go_into_each_aggregate():
    assert filtered("min(struct(a, ')')).x + sum(b) FILTER (WHERE b > (1))", "ok") == "min(struct(a, ')')) FILTER (WHERE ok).x + sum(b) FILTER (WHERE ( b > (1)) AND ok)"
