"""Byte files written and read by Spark's own writers and readers, so that any store they reach will do."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_images(df: DataFrame, path: str, image: str, ending: str, images_per_file: int = 1, compression: str = "none") -> None:
    """Writes the bytes of column image, each followed by ending, into files of a few images each.

    The text writer emits a string's bytes as they are; its commit protocol keeps lost or repeated tasks
    from leaving partial files.
    """
    (
        df.select(F.col(image).cast("string").alias("value"))
        .write.option("lineSep", ending)
        .option("maxRecordsPerFile", images_per_file)
        .option("compression", compression)
        .text(path)
    )


def read_images(spark: SparkSession, path: str) -> DataFrame:
    """(path, content) of each file."""
    return spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("path", "content")
