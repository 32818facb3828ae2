"""Physical plans that the design counts on."""

import re

from pyspark.sql import functions as F

from roundgraph.algorithms.contraction import either_way
from roundgraph.algorithms.forest import hook_min_edge
from roundgraph.algorithms.hooking import best_neighbour_parent, push_parent
from roundgraph.operators.joins import pull_join, push_join
from roundgraph.plans.planner import choose_pull_plan
from roundgraph.plans.rounds import RoundRunner
from roundgraph.relational import catalog
from roundgraph.sources import formats
from roundgraph.tables import GraphTables


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_reads_what_it_needs(spark, small):
    plan = plan_of(catalog.QUERIES["scan_parquet_pruned"](spark, small))
    assert re.search(r"ReadSchema: struct<l_orderkey:bigint,l_quantity:double>", plan)
    assert "GreaterThanOrEqual(l_quantity,49.0)" in plan


def test_folds_on_edges_are_partial_before_the_exchange(spark):
    edges = spark.range(1000).select((F.col("id") % 7).alias("id1"), F.col("id").alias("id2"))
    nodes = spark.range(7)
    plan = plan_of(pull_join(nodes, edges, "id1", {"lo": "min(E.id2)"}).df)
    assert plan.index("functions=[min(") < plan.index("Exchange hashpartitioning(id1") < plan.index("functions=[partial_min(")
    assert "SortAggregate" not in plan


def test_hooks_fold_edges_before_they_are_sent(spark):
    """Between the push along the edges and the next exchange there is a partial fold, in both hooks and both methods."""
    g = GraphTables(spark.range(50), spark.range(1000).select((F.col("id") % 50).alias("id1"), (F.col("id") * 7 % 50).alias("id2"), F.lit(1.0).alias("w")))
    stars = g.nodes.select("id", F.col("id").alias("p"), F.lit(1).alias("s"))
    pushed = push_parent(stars, g.edges)
    plain, mixed = (plan_of(best_neighbour_parent(stars, pushed, c)) for c in (True, False))
    assert "partial_min(p1" in plain
    assert len(re.findall(r"HashAggregate\(keys=\[id2#\d+L, p1#\d+L\], functions=\[\]", mixed)) == 2
    assert "partial_min(struct(w" in plan_of(hook_min_edge(stars, g.edges))
    contracted = plan_of(either_way(g.edges).groupBy("id").agg(F.min("other")))
    assert "functions=[partial_min(other" in contracted


def test_plan_choice():
    assert choose_pull_plan({"m": "min(E.p1)"}) == "eager"
    assert choose_pull_plan({"m": "min(E.p1) FILTER (WHERE E.p1 <> V.p)"}) == "join_fold"
    assert choose_pull_plan({"m": "min(E.p1)"}, "V.s = 1") == "join_fold"


def test_bucketed_edges_stay_where_they_are(spark):
    edges = spark.range(1000).select((F.col("id") % 50).alias("id1"), F.col("id").alias("id2"))
    table = formats.write_bucketed(edges, "bucketed_for_plan", "id1", 4)
    nodes = spark.range(50).hint("merge")
    plan = plan_of(push_join(nodes, table, "id1", {"x": "V.id"}).df)
    edge_side = plan[: plan.index("bucketed_for_plan")]
    assert "SelectedBucketsCount: 4 out of 4" in plan
    assert "Exchange" not in edge_side.split("SortMergeJoin")[-1].split("+-")[1]
    folded = plan_of(table.groupBy("id1").agg(F.min("id2")))
    assert "Exchange" not in folded
    spark.sql("drop table bucketed_for_plan")


def test_placed_edges_are_not_sent_again(spark):
    run = RoundRunner(spark)
    edges = run.place(spark.range(1000).select((F.col("id") % 50).alias("id1"), F.col("id").alias("id2")), "id1")
    plan = plan_of(push_join(spark.range(50).hint("merge"), edges, "id1", {"x": "V.id"}).df)
    assert plan.count("Exchange hashpartitioning") <= 1 and "SelectedBucketsCount: 4 out of 4" in plan
    assert "Exchange" not in plan_of(edges.groupBy("id1").count())
    assert edges.count() == 1000


def test_written_rounds_end_lineage(spark):
    run = RoundRunner(spark)
    df = spark.range(100)
    for i in range(6):
        df, seen = run.write(df.withColumn("id", F.col("id") + 1), "step", counters={"even": F.col("id") % 2 == 0})
        assert seen == {"rows": 100, "even": 50}
    assert plan_of(df).count("Scan parquet") == 1 and plan_of(df).count("Project") == 0
    assert len(run.meter.steps) == 6 and run.meter.disk_rows == 600
