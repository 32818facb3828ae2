"""What jobs cost, read from the metrics that Spark keeps of its stages."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass

from py4j.protocol import Py4JJavaError
from pyspark.sql import SparkSession

GROUP, DESCRIPTION = "spark.jobGroup.id", "spark.job.description"


@dataclass
class Cost:
    exchanges: int = 0
    sent_rows: int = 0
    sent_bytes: int = 0
    task_rows: int = 0
    task_bytes: int = 0
    held_bytes: int = 0
    spilled_bytes: int = 0
    disk_bytes: int = 0
    cpu_seconds: float = 0.0
    busiest_cpu: float = 0.0


@contextmanager
def jobs_of(spark: SparkSession, measure: bool = True) -> Iterator[Cost]:
    """The cost of the jobs that the body runs, filled in when it ends; the caller's job group is put back."""
    cost = Cost()
    if not measure:
        yield cost
        return
    context, group = spark.sparkContext, uuid.uuid4().hex
    before = context.getLocalProperty(GROUP), context.getLocalProperty(DESCRIPTION)
    context.setLocalProperty(GROUP, group)
    try:
        yield cost
    finally:
        for name, value in zip((GROUP, DESCRIPTION), before):
            context.setLocalProperty(name, value)
        _read(spark, group, cost)


def _read(spark: SparkSession, group: str, cost: Cost) -> None:
    context = spark.sparkContext
    scala = context._jsc.sc()
    scala.listenerBus().waitUntilEmpty(30_000)
    tracker, store = context.statusTracker(), scala.statusStore()
    infos = [tracker.getJobInfo(j) for j in tracker.getJobIdsForGroup(group)]
    highest = context._gateway.new_array(context._jvm.double, 1)
    highest[0] = 1.0
    for stage in sorted({s for i in infos if i is not None for s in i.stageIds}):
        try:
            data = store.lastStageAttempt(stage)
        except Py4JJavaError:  # never begun: an earlier stage's output served
            continue
        if data.status().toString() != "COMPLETE":
            continue
        sent = data.shuffleWriteRecords()
        cost.exchanges += bool(sent)
        cost.sent_rows += sent
        cost.sent_bytes += data.shuffleWriteBytes()
        cost.spilled_bytes += data.memoryBytesSpilled()
        cost.disk_bytes += data.outputBytes()
        cost.cpu_seconds += data.executorCpuTime() / 1e9
        summary = store.taskSummary(stage, data.attemptId(), highest)
        if summary.isDefined():
            found = summary.get()
            read = found.shuffleReadMetrics()
            cost.task_rows = max(cost.task_rows, int(read.readRecords().apply(0)))
            cost.task_bytes = max(cost.task_bytes, int(read.readBytes().apply(0)))
            cost.held_bytes = max(cost.held_bytes, int(found.peakExecutionMemory().apply(0)))
            cost.busiest_cpu = max(cost.busiest_cpu, found.executorCpuTime().apply(0) / 1e9)
