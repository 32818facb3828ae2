"""What the operators share: shared-folder tables, Arrow maps, words and code-point offsets."""

from __future__ import annotations

import atexit
import ctypes
import gc
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Lower-cased ASCII letters, digits and every non-ASCII byte are word bytes; the rest separates words.
#: On UTF-8 bytes this is the word class ``[^\x00-\x2F\x3A-\x60\x7B-\x7F]+`` after lower-casing A-Z.
WORD_TABLE = bytes(
    b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256)
)

#: Rows that Spark puts in an Arrow batch, where the session has its default: two batches of long texts are in
#: memory on either side of the pipe.
BATCH_ROWS, DEFAULT_BATCH_ROWS = 2048, "10000"
#: Rows of an Arrow batch that a Python step turns into Python objects at once.
SLICE_ROWS = 512


#: Gives freed memory back, with the C library that has such a call.
TRIM = getattr(ctypes.CDLL(None), "malloc_trim", None)


def words(text: bytes | None) -> list[bytes]:
    """The words of a UTF-8 text; none for null."""
    return text.translate(WORD_TABLE).split() if text else []


def shared_dir(spark: SparkSession) -> str:
    """A new folder name below the cluster's shared checkpoint folder. Where none is set, local mode gets a temporary
    one and a cluster, whose machines wouldn't see each other's, an error."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        base = f"file://{tempfile.mkdtemp(prefix='roundgraph-')}"
        spark.sparkContext.setCheckpointDir(base)
    path = f"{base.rstrip('/')}/llm-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # noqa: BLE001  the session is gone at exit: the folder's owner cleans it
        pass


def stored(df: DataFrame, name: str = "table", compression: str = "zstd") -> DataFrame:
    """df written as Parquet in the shared folder and read again: cuts lineage and survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/{name}"
    df.write.option("compression", compression).parquet(path)
    table = df.sparkSession.read.schema(df.schema).parquet(path)
    table.stored_in = path
    return table


def discard(spark: SparkSession, *tables: DataFrame) -> None:
    """Deletes stored tables that nothing reads any more, and has the driver collect its garbage: Spark deletes a
    shuffle's files once the driver has let go of it, which may else be long after its last use."""
    for table in tables:
        _remove(spark, table.stored_in)
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def small_batches(spark: SparkSession) -> None:
    """Batches that bound the memory of long texts, where the session has Spark's default."""
    setting = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(setting) == DEFAULT_BATCH_ROWS:
        spark.conf.set(setting, BATCH_ROWS)


def utf8(df: DataFrame, key: str, text: str, *more: str) -> DataFrame:
    """(key, text as UTF-8 bytes, more...): what byte-level scans read; other columns are pruned."""
    small_batches(df.sparkSession)
    return df.select(F.col(key), F.col(text).cast("binary").alias(text), *(F.col(c) for c in more))


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    """Parts of the batches; memory that a part's work has freed goes back before the next."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
        pa.default_memory_pool().release_unused()
        if TRIM is not None:
            TRIM(0)


def map_rows(df: DataFrame, schema: str, make: Callable[[], Callable[[dict], dict]], rows: int = SLICE_ROWS) -> DataFrame:
    """Arrow map; make() runs once in each task and gives the function from a slice's columns to output columns."""
    from pyspark.sql.types import StructType
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(StructType.fromDDL(schema))
    names = arrow.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for part in slices(batches, rows):
            out = step({n: part.column(i).to_pylist() for i, n in enumerate(part.schema.names)})
            yield pa.RecordBatch.from_arrays([pa.array(out[n], arrow.field(n).type) for n in names], schema=arrow)

    return df.mapInArrow(run, schema)


class CodePoints:
    """Code-point offsets of ascending or repeated byte offsets of one UTF-8 text, each byte decoded once."""

    def __init__(self, text: bytes):
        self.text, self.plain = text, text.isascii()

    def of(self, offsets: list[int]) -> dict[int, int]:
        if self.plain:
            return {o: o for o in offsets}
        out, at, points = {}, 0, 0
        for o in sorted(set(offsets)):
            points += len(self.text[at:o].decode("utf-8", "replace"))
            out[o], at = points, o
        return out


#: Rows of a bucket of neighbouring ids, and how many buckets there are at most.
BUCKET_ROWS, MOST_BUCKETS = 1024, 8192


def id_bounds(ids: DataFrame, rows: int = BUCKET_ROWS, most: int = MOST_BUCKETS) -> list[int]:
    """Ascending ids of the one column of ids that cut it into buckets of about as many rows each."""
    name = ids.columns[0]
    n = ids.count()
    buckets = max(1, min(most, n // rows))
    shares = [i / buckets for i in range(1, buckets)]
    if not shares:
        return []
    return sorted(set(ids.agg(F.percentile_approx(name, shares, 10 * most)).first()[0]))


def bucket_of(key: Column, bounds: list[int]) -> Column:
    """How many of the ascending bounds are at most key: a binary search."""
    depth = max(1, len(bounds).bit_length())
    padded = F.lit([*bounds, *[(1 << 63) - 1] * ((1 << depth) - len(bounds))])
    steps = F.array(*(F.lit(1 << i) for i in reversed(range(depth))))
    return F.aggregate(steps, F.lit(0), lambda lo, w: F.when(F.get(padded, lo + w - 1) <= key, lo + w).otherwise(lo))
