"""Rounds: bounded by an exchange, written to shared storage, with counters read by the driver."""

from __future__ import annotations

import atexit
import re
import tempfile
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field, fields
from functools import reduce

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from .metrics import Cost, jobs_of


class BudgetExceeded(RuntimeError):
    """A method needs more time or memory than it was given; reported as INF."""


@dataclass
class Step:
    """One written table: what it took and, where the meter measures, what its exchanges sent and its tasks held."""

    iteration: int
    step: str
    rows: int
    seconds: float
    cost: Cost = field(default_factory=Cost)


@dataclass
class Meter:
    """Iterations, rows and seconds of a run; with ``measure`` also the cost of each job, from Spark's own metrics.

    rounds counts the exchanges that were carried out; sent_rows and sent_bytes what all of them wrote, peak_rows what
    the jobs of one step sent at most; task_rows and task_bytes what one task received in a stage at most, which is
    a machine's share where there are as many partitions as machines; held_bytes the execution memory of a task and
    spilled_bytes what didn't fit; cpu_seconds the tasks' CPU time, busiest_cpu that of the busiest task; disk_rows the
    rows of the written tables. max_group_rows are the rows that a method holds of one group, for those that hold any.
    """

    run: str = ""
    measure: bool = False
    steps: list[Step] = field(default_factory=list)
    iterations: int = 0
    max_group_rows: int = 1
    began: float = field(default_factory=time.time)
    time_cap: float | None = None

    @property
    def elapsed(self) -> float:
        return time.time() - self.began

    def add(self, step: str, rows: int, seconds: float, cost: Cost | None = None) -> None:
        self.steps.append(Step(self.iterations, step, rows, seconds, cost or Cost()))
        if self.time_cap is not None and self.elapsed > self.time_cap:
            raise BudgetExceeded(f"{self.run}: over {self.time_cap} s")

    def total(self, what: str) -> float:
        return sum(getattr(s.cost, what) for s in self.steps)

    def most(self, what: str) -> float:
        return max((getattr(s.cost, what) for s in self.steps), default=0)

    @property
    def rounds(self) -> int:
        return int(self.total("exchanges"))

    @property
    def sent_rows(self) -> int:
        return int(self.total("sent_rows"))

    @property
    def peak_rows(self) -> int:
        return int(self.most("sent_rows"))

    @property
    def disk_rows(self) -> int:
        return sum(s.rows for s in self.steps)

    def table(self, spark: SparkSession) -> DataFrame:
        names = [f.name for f in fields(Cost)]
        rows = [(self.run, s.iteration, s.step, s.rows, float(s.seconds), *(float(getattr(s.cost, n)) for n in names)) for s in self.steps]
        return spark.createDataFrame(rows, "run string, iteration int, step string, rows long, seconds double, " + ", ".join(f"{n} double" for n in names))


def shared_folder(spark: SparkSession) -> str:
    """A new folder below the cluster's checkpoint folder. Where none is set, local mode gets a temporary one and a
    cluster, whose machines wouldn't see each other's, an error."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        base = f"file://{tempfile.mkdtemp(prefix='roundgraph-')}"
        spark.sparkContext.setCheckpointDir(base)
    path = f"{base.rstrip('/')}/rounds-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # noqa: BLE001  the session is gone at exit: the folder's owner cleans it
        pass


def _drop(spark: SparkSession, name: str) -> None:
    try:
        spark.sql(f"DROP TABLE IF EXISTS {name}")
    except Exception:  # noqa: BLE001  the session is gone at exit, and with it the names of local catalogs
        pass


class RoundRunner:
    """Writes each round's table as Parquet, so that lineage ends there and a lost executor loses no state.

    The round before the last is deleted once the next is written.
    """

    def __init__(self, spark: SparkSession, meter: Meter | None = None):
        self.spark, self.meter, self.folder, self.n = spark, meter or Meter(), shared_folder(spark), 0
        self.kept: dict[str, list[str]] = {}
        self.parts: dict[str, list[DataFrame]] = {}

    def write(self, df: DataFrame, name: str, counters: dict[str, Column] | None = None, keep: bool = False) -> tuple[DataFrame, dict[str, int]]:
        """The table read again, and its counters; "rows" is always among them."""
        seen = Observation(f"{name}-{uuid.uuid4().hex}")
        asked = {"rows": F.lit(True), **(counters or {})}
        counted = df.observe(seen, *(F.count_if(c).alias(k) for k, c in asked.items()))
        self.n += 1
        path, began = f"{self.folder}/{self.n:04d}-{name}", time.time()
        with jobs_of(self.spark, self.meter.measure) as cost:
            counted.write.parquet(path)
        found = {k: int(seen.get.get(k) or 0) for k in asked}
        self.meter.add(name, found["rows"], time.time() - began, cost)
        if not keep:
            earlier = self.kept.setdefault(name, [])
            earlier.append(path)
            if len(earlier) > 2:
                self._delete(earlier.pop(0))
        return self.spark.read.schema(df.schema).parquet(path), found

    def place(self, edges: DataFrame, by: str) -> DataFrame:
        """edges written once in buckets by ``by``, as many as there are shuffle partitions: joins with them on it, and
        folds by it, need no exchange of them. The table's files lie in the run's folder; its name goes at exit."""
        buckets, name = int(self.spark.conf.get("spark.sql.shuffle.partitions")), f"roundgraph_{uuid.uuid4().hex[:16]}"
        began = time.time()
        with jobs_of(self.spark, self.meter.measure) as cost:
            dealt = edges.repartition(buckets, F.col(by)).write.bucketBy(buckets, by).sortBy(by).format("parquet")
            dealt.option("path", f"{self.folder}/{name}").saveAsTable(name)
        atexit.register(_drop, self.spark, name)
        self.meter.add("place", 0, time.time() - began, cost)
        return self.spark.table(name)

    def keep(self, df: DataFrame, name: str) -> None:
        """Part of a written table that the result is made of."""
        self.parts.setdefault(name, []).append(df)

    def kept_rows(self, name: str, schema: str) -> DataFrame:
        """All parts kept under a name: as many as there were iterations."""
        parts = self.parts.get(name, [])
        return reduce(DataFrame.unionByName, parts) if parts else self.spark.createDataFrame([], schema)

    def until(self, step: Callable[[int], bool], max_iterations: int | None = None) -> int:
        """Calls step(i) until it returns True; i from 1."""
        i = 0
        while max_iterations is None or i < max_iterations:
            i += 1
            self.meter.iterations = i
            if step(i):
                break
        return i

    def _delete(self, path: str) -> None:
        _remove(self.spark, path)
