"""Cost classes and their budgets, side-by-side runs, and the three goals."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..algorithms.components import components
from ..algorithms.forest import spanning_forest
from ..baselines.components import hash_greater_to_min, hash_to_min
from ..baselines.forests import msf_multi_round, msf_one_round
from ..plans.rounds import BudgetExceeded, Meter
from ..tables import GraphTables

CLASSES = ("dense", "minimal", "scalable")


def class_budget(n: int, m: int, c: float, t: int) -> dict[str, tuple[float, float, float]]:
    """Per class: rows of memory on a machine, rows of traffic a round, and rounds."""
    return {
        "dense": (n ** (1 + c / 2), m ** (1 + c / 2), 1.0),
        "minimal": ((n + m) / t, float(n + m), 1.0),
        "scalable": (1.0, float(n + m), math.log2(max(2, n))),
    }


def class_table(graph: GraphTables, c: float, t: int) -> DataFrame:
    """(class, memory, traffic, rounds) of the graph's size, rounded to 3 digits."""
    size = graph.nodes.agg(F.count("*").alias("n")).crossJoin(graph.edges.agg(F.count("*").alias("m")))  # one row each
    n, m = F.col("n").cast("double"), F.col("m").cast("double")
    rows = [
        ("dense", F.pow(n, F.lit(1 + c / 2)), F.pow(m, F.lit(1 + c / 2)), F.lit(1.0)),
        ("minimal", (n + m) / t, n + m, F.lit(1.0)),
        ("scalable", F.lit(1.0), n + m, F.log2(n)),
    ]
    made = F.explode(F.array(*(F.struct(F.lit(k).alias("class"), F.round(a, 3).alias("memory"), F.round(b, 3).alias("traffic"), F.round(r, 3).alias("rounds")) for k, a, b, r in rows)))
    return size.select(made.alias("x")).select("x.*")


def check_run(meter: Meter, n: int, m: int, slack: float = 4.0) -> dict[str, bool | None]:
    """Whether a run kept to the scalable class: rows held of one group, rows sent by the exchanges of any step, each
    exchange sending n + m at most but for a factor, and iterations. None where the meter didn't measure."""
    sent = max((s.cost.sent_rows / s.cost.exchanges for s in meter.steps if s.cost.exchanges), default=None)
    return {
        "memory": meter.max_group_rows <= 1,
        "traffic": None if sent is None else sent <= slack * (n + m),
        "rounds": meter.iterations <= 2 * math.ceil(math.log2(max(2, n))) + 4,
    }


def measured(name: str, method: Callable[[Meter], DataFrame], time_cap: float | None = None) -> tuple:
    """A row of SHAPE: INF is the status of a run beyond its budget."""
    meter = Meter(name, measure=True, time_cap=time_cap)
    began = time.time()
    try:
        rows = method(meter).count()
        status = "ok"
    except BudgetExceeded as e:
        rows, status = None, f"INF: {e}"
    costs = (meter.rounds, meter.sent_rows, meter.peak_rows, int(meter.most("task_rows")), int(meter.most("task_bytes")), int(meter.most("held_bytes")), meter.disk_rows, meter.total("cpu_seconds"))
    return name, status, time.time() - began, meter.iterations, *costs, meter.max_group_rows, rows


SHAPE = (
    "method string, status string, seconds double, iterations int, rounds int, sent_rows long, peak_rows long, task_rows long, "
    "task_bytes long, held_bytes long, disk_rows long, cpu_seconds double, held_rows long, rows long"
)


def compare_components(graph: GraphTables, memory_budget_rows: int | None = None, time_cap: float | None = None) -> DataFrame:
    runs = [
        measured("ours", lambda m: components(graph, meter=m), time_cap),
        measured("hash to min", lambda m: hash_to_min(graph, meter=m), time_cap),
        measured("hash greater to min", lambda m: hash_greater_to_min(graph, memory_budget_rows=memory_budget_rows, meter=m), time_cap),
    ]
    return graph.nodes.sparkSession.createDataFrame(runs, SHAPE)


def compare_forests(graph: GraphTables, memory_budget_rows: int | None = None, k: int = 4, eps: float = 0.2, time_cap: float | None = None) -> DataFrame:
    runs = [
        measured("ours", lambda m: spanning_forest(graph, meter=m), time_cap),
        measured("one round", lambda m: msf_one_round(graph, k, memory_budget_rows=memory_budget_rows, meter=m), time_cap),
        measured("multi round", lambda m: msf_multi_round(graph, eps, memory_budget_rows=memory_budget_rows, meter=m), time_cap),
    ]
    return graph.nodes.sparkSession.createDataFrame(runs, SHAPE)


def scale_curve(seconds: dict[int, float]) -> dict[int, float]:
    """Time at each size over the time at the smallest."""
    return {k: v / seconds[min(seconds)] for k, v in seconds.items()}


def speedup_curve(seconds: dict[int, float]) -> dict[int, float]:
    """Time with the fewest machines over the time with each number."""
    return {k: seconds[min(seconds)] / v for k, v in seconds.items()}


def ratio(baseline: float, ours: float) -> float:
    return baseline / ours


def goal_report(spark: SparkSession, graph: GraphTables, partitions: Sequence[int] = (1, 4, 8)) -> DataFrame:
    """(partitions, seconds, iterations, bound, components): scalability, stability and the same answer throughout.

    The number of shuffle partitions stands in for machines and is put back afterwards.
    """
    before, rows = spark.conf.get("spark.sql.shuffle.partitions"), []
    n = graph.nodes.count()
    try:
        for t in partitions:
            spark.conf.set("spark.sql.shuffle.partitions", str(t))
            meter, began = Meter("components"), time.time()
            found = components(graph, meter=meter).select("p").distinct().count()
            rows.append((t, time.time() - began, meter.iterations, 2 * math.ceil(math.log2(max(2, n))) + 4, found))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    return spark.createDataFrame(rows, "partitions int, seconds double, iterations int, bound int, components long")


def assert_same_partition(left: DataFrame, right: DataFrame) -> None:
    """Raises AssertionError unless two labellings (id, p) have the same nodes and the same groups of them, whatever
    the groups are called: every label of one side has to meet one label of the other, and the reverse."""
    a, b = left.select("id", F.col("p").alias("a")), right.select("id", F.col("p").alias("b"))
    met = a.join(b, "id", "full_outer")
    lone = met.where("a is null or b is null").count()
    names = met.agg(F.count_distinct("a").alias("a"), F.count_distinct("b").alias("b"), F.count_distinct("a", "b").alias("pairs")).first()
    if lone or not names.a == names.b == names.pairs:
        raise AssertionError(f"{lone} nodes on one side only; {names.a} and {names.b} groups that meet in {names.pairs} pairs")


def assert_msf(forest: DataFrame, graph: GraphTables, expected: DataFrame, weight: str = "w", digits: int = 6) -> None:
    """Raises AssertionError unless forest (id1, id2, w) is made of edges of the graph, has a node fewer than each
    component, joins what the graph joins, and weighs as much as ``expected``."""
    edges = graph.edges.select(F.least("id1", "id2").alias("id1"), F.greatest("id1", "id2").alias("id2"), F.col(weight).alias("w")).distinct()
    strange = forest.join(edges, ["id1", "id2", "w"], "left_anti").count()
    both = forest.select("id1", "id2").union(forest.select("id2", "id1"))
    own, whole = components(GraphTables(graph.nodes, both)), components(graph)
    assert_same_partition(own, whole)
    n, parts = graph.nodes.count(), whole.select("p").distinct().count()
    weigh = lambda df: df.agg(F.count("*").alias("n"), F.round(F.sum("w"), digits).alias("w")).first()
    found, asked = weigh(forest), weigh(expected)
    if strange or found.n != n - parts or tuple(found) != tuple(asked):
        raise AssertionError(f"{strange} edges that the graph lacks, {found.n} edges for {n} nodes in {parts} parts, weight {found.w} against {asked.w}")


def machine_sweep(method: Callable[[Meter], DataFrame], spark: SparkSession, machines: Sequence[int] = (4, 7, 10, 13, 16)) -> list[tuple[int, float, Meter]]:
    """(t, seconds, meter) with t shuffle partitions, which stand in for machines, and which are put back afterwards."""
    setting, out = "spark.sql.shuffle.partitions", []
    before = spark.conf.get(setting)
    try:
        for t in machines:
            spark.conf.set(setting, str(t))
            meter, began = Meter(measure=True), time.time()
            method(meter).write.format("noop").mode("overwrite").save()
            out.append((t, time.time() - began, meter))
    finally:
        spark.conf.set(setting, before)
    return out


def communication(sweep: list[tuple[int, float, Meter]], spark: SparkSession) -> DataFrame:
    """(machines, seconds, speed_up, task_rows, task_bytes, sent_rows, cpu_seconds, busiest_cpu): what one machine receives
    in a round at most, and takes of the CPU, beside the totals."""
    times = speedup_curve({t: s for t, s, _ in sweep})
    rows = [(t, s, times[t], int(m.most("task_rows")), int(m.most("task_bytes")), m.sent_rows, m.total("cpu_seconds"), m.most("busiest_cpu")) for t, s, m in sweep]
    return spark.createDataFrame(rows, "machines int, seconds double, speed_up double, task_rows long, task_bytes long, sent_rows long, cpu_seconds double, busiest_cpu double")
