"""Meters count what jobs send, and exactness helpers tell right from wrong."""

import pytest
from pyspark.sql import functions as F

from roundgraph.algorithms.components import components
from roundgraph.algorithms.forest import spanning_forest
from roundgraph.baselines.components import hash_greater_to_min, hash_to_min
from roundgraph.baselines.local import local_msf
from roundgraph.costs import classes, degree
from roundgraph.plans.metrics import jobs_of
from roundgraph.plans.rounds import Meter
from roundgraph.tables import GraphTables, symmetrize


def graph(spark, edges, nodes):
    e = spark.createDataFrame([(a, b, float(w)) for a, b, w in edges], "id1 long, id2 long, w double")
    return GraphTables(spark.createDataFrame([(n,) for n in nodes], "id long"), symmetrize(e))


def test_an_exchange_is_counted_row_by_row(spark):
    rows = spark.range(0, 1000, 1, 5).withColumn("k", F.col("id") % 10)
    with jobs_of(spark) as cost:
        rows.repartition(4, "k").write.format("noop").mode("overwrite").save()
    assert (cost.exchanges, cost.sent_rows) == (1, 1000) and 250 <= cost.task_rows < 1000 and cost.sent_bytes > 1000
    with jobs_of(spark) as folded:
        rows.groupBy("k").count().write.format("noop").mode("overwrite").save()
    assert (folded.exchanges, folded.sent_rows) == (1, 50)
    assert spark.sparkContext.getLocalProperty("spark.jobGroup.id") is None


def test_jobs_of_others_are_not_counted(spark):
    with jobs_of(spark) as outer:
        spark.range(100).repartition(3, "id").count()
        with jobs_of(spark) as inner:
            spark.range(50).repartition(3, "id").count()
    assert inner.sent_rows < outer.sent_rows <= 100 + 16


def test_meter_of_a_run(spark):
    g = graph(spark, [(i, i + 1, 1) for i in range(60)], range(61))
    meter = Meter("components", measure=True)
    components(g, meter=meter).count()
    assert meter.rounds > meter.iterations and meter.sent_rows >= meter.peak_rows > 0 and meter.disk_rows >= 61
    table = meter.table(spark)
    assert table.agg(F.sum("sent_rows")).first()[0] == meter.sent_rows and {"step", "task_rows", "held_bytes", "cpu_seconds"} <= set(table.columns)


def test_greater_to_min_holds_a_component(spark):
    """A node's set grows to its whole component, which is what it fails for."""
    g = graph(spark, [(i, i + 1, 1) for i in range(40)], range(45))
    meter = Meter()
    found = hash_greater_to_min(g, meter=meter)
    classes.assert_same_partition(found, hash_to_min(g))
    assert meter.max_group_rows >= 41


def test_partitions(spark):
    make = lambda rows: spark.createDataFrame(rows, "id long, p long")
    classes.assert_same_partition(make([(1, 1), (2, 1), (3, 3)]), make([(1, 7), (2, 7), (3, 8)]))
    for wrong in ([(1, 7), (2, 7), (3, 7)], [(1, 7), (2, 8), (3, 9)], [(1, 7), (2, 7)]):
        with pytest.raises(AssertionError):
            classes.assert_same_partition(make([(1, 1), (2, 1), (3, 3)]), make(wrong))


def test_forests(spark):
    edges = [(1, 2, 1.0), (2, 3, 5.0), (1, 3, 2.0), (4, 5, 1.0)]
    g = graph(spark, edges, range(1, 7))
    expected = spark.createDataFrame(local_msf(edges), "id1 long, id2 long, w double")
    classes.assert_msf(spanning_forest(g), g, expected)
    for wrong in ([(1, 2, 1.0), (2, 3, 5.0), (4, 5, 1.0)], [(1, 2, 1.0), (4, 5, 1.0)], [(1, 2, 1.0), (1, 3, 3.0), (4, 5, 1.0)]):
        with pytest.raises(AssertionError):
            classes.assert_msf(spark.createDataFrame(wrong, "id1 long, id2 long, w double"), g, expected)


def test_sweep_and_diameter(spark):
    g = graph(spark, [(i, i + 1, 1) for i in range(20)], range(30))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    table = classes.communication(classes.machine_sweep(lambda m: components(g, meter=m), spark, (1, 4)), spark).collect()
    assert [r.machines for r in table] == [1, 4] and table[0].speed_up == 1.0 and table[1].task_rows <= table[0].task_rows
    assert spark.conf.get("spark.sql.shuffle.partitions") == before
    assert degree.graph_stats(g, diameter=True).first().diameter == 20
    empty = GraphTables(spark.createDataFrame([(1,)], "id long"), spark.createDataFrame([], "id1 long, id2 long"))
    assert degree.graph_stats(empty, diameter=True).first().diameter == 0
