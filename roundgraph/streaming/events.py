"""Streams of events: windowed edge tables, late rows, state for each user, and labels kept up to date.

The file source reads a table's Parquet file by file. ``drained`` runs a query over what is there and returns
the written result, as a batch would.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..plans.rounds import RoundRunner, shared_folder
from ..tables import GraphTables, nodes_of, symmetrize

WATERMARK = "30 days"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """Events with ts as a timestamp that watermarks accept."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    folder, _, name = path.rpartition("/")
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    whole = target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(target).isDirectory()
    rows = source.parquet(path) if whole else source.option("pathGlobFilter", name).parquet(folder)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append", name: str = "out") -> DataFrame:
    """All the stream gives by now, written below the shared folder and read again."""
    spark, folder = stream.sparkSession, shared_folder(stream.sparkSession)
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{folder}/{name}").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{folder}/{name}")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/{name}-{number:06d}")
        latest.append(f"{folder}/{name}-{number:06d}")

    latest: list[str] = []
    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(latest[-1])


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = event_stream(spark, sf_dir).withWatermark("ts", WATERMARK).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return drained(counted.select(F.col("w.start").alias("day"), "event_type", "n"), "complete").select(F.to_date("day").alias("day"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = event_stream(spark, sf_dir).withWatermark("ts", WATERMARK).groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return drained(counted.select(F.col("w.start").alias("day"), "n"), "complete").select(F.to_date("day").alias("day"), "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    grouped = event_stream(spark, sf_dir).withWatermark("ts", WATERMARK).groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drained(grouped.select("user_id", F.col("w.start").alias("start"), "n"), "complete").select("user_id", F.unix_micros("start").alias("start_us"), "n")


def first_of_each(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Streaming duplicates removed by user and type."""
    rows = event_stream(spark, sf_dir).select("user_id", "event_type", "ts").withWatermark("ts", WATERMARK)
    return drained(rows.dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type"))


class Chain(StatefulProcessor):
    """Edges from each event of a user to the next; the last event is the only state."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.last = handle.getValueState("last", "event_id bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:  # noqa: N802
        found = pd.concat(list(rows)).sort_values(["ts", "event_id"])["event_id"].tolist()
        before = self.last.get()
        chain = ([before[0]] if before is not None else []) + found
        self.last.update((found[-1],))
        yield pd.DataFrame({"id1": chain[:-1], "id2": chain[1:]}, dtype="int64")

    def close(self) -> None:
        pass


def stateful_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The chain graph's edges, made online; events of a user come in time order, one batch after another."""
    rows = event_stream(spark, sf_dir).select("user_id", "event_id", "ts")
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        edges = rows.groupBy("user_id").transformWithStateInPandas(Chain(), "id1 long, id2 long", "append", "none")
        return drained(edges)
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)


def last_event_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, events, last_id) by arbitrary state in pandas, updated with each batch."""

    def update(key, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, last = state.get if state.exists else (0, -1)
        for part in parts:
            n += len(part)
            last = max(last, int(part["event_id"].max()))
        state.update((n, last))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n], "last_id": [last]})

    rows = event_stream(spark, sf_dir).select("user_id", "event_id")
    kept = rows.groupBy("user_id").applyInPandasWithState(update, "user_id long, events long, last_id long", "n long, last long", "update", "NoTimeout")
    every: list[str] = []
    folder = shared_folder(spark)

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{folder}/batch-{number:06d}")
        every.append(f"{folder}/batch-{number:06d}")

    query = kept.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    seen = spark.read.parquet(*every)
    return seen.groupBy("user_id").agg(F.max_by(F.struct("events", "last_id"), "batch").alias("s")).select("user_id", "s.events", "s.last_id")


def merge_labels(labels: DataFrame | None, fresh: DataFrame, components: Callable[[GraphTables], DataFrame]) -> DataFrame:
    """Component labels after new edges: old labels count as star edges."""
    edges = fresh.select("id1", "id2")
    if labels is not None:
        edges = edges.union(labels.select(F.col("id").alias("id1"), F.col("p").alias("id2")))
    nodes = nodes_of(edges)
    return components(GraphTables(nodes, symmetrize(edges.where("id1 <> id2"))))


def components_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, p): components of user - event type - day links, merged batch by batch."""
    from ..algorithms.components import components
    from ..functions.ids import typed_id

    rows = event_stream(spark, sf_dir).select(typed_id(F.col("event_id"), 0, 2).alias("id1"), typed_id(F.col("user_id"), 1, 2).alias("id2"))
    run, state = RoundRunner(spark), {}

    def merge(batch: DataFrame, number: int) -> None:
        known, _ = run.write(batch, "batch")
        state["labels"], _ = run.write(merge_labels(state.get("labels"), known, components), "labels")

    query = rows.writeStream.foreachBatch(merge).option("checkpointLocation", f"{run.folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return state["labels"]


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(day, n): a second file, ten years older than the first, comes after the watermark passed and is dropped."""
    folder = f"{shared_folder(spark)}/late-{uuid.uuid4().hex[:8]}"
    rows = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    schema = rows.schema
    out = f"{folder}/out"

    def run() -> None:
        stream = spark.readStream.schema(schema).parquet(f"{folder}/in")
        counted = stream.withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("day"), "n")
        counted.writeStream.format("parquet").option("path", out).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()

    rows.coalesce(1).write.mode("append").parquet(f"{folder}/in")
    run()
    rows.limit(5).withColumn("ts", F.expr("ts - interval 10 years")).coalesce(1).write.mode("append").parquet(f"{folder}/in")
    run()
    return spark.read.parquet(out).select(F.to_date("day").alias("day"), "n")
