"""Writers and readers of node and edge tables; every path lies in the shared folder."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.rounds import shared_folder


def roundtrip(df: DataFrame, fmt: str) -> DataFrame:
    """df written as fmt and read with its own schema, never an inferred one."""
    path = f"{shared_folder(df.sparkSession)}/{fmt}"
    df.write.format(fmt).save(path)
    return df.sparkSession.read.schema(df.schema).format(fmt).load(path)


def write_edge_text(edges: DataFrame, path: str) -> None:
    """One edge a line, ends separated by a tab."""
    edges.select(F.concat_ws("\t", "id1", "id2").alias("value")).write.text(path)


def read_edge_text(spark, path: str) -> DataFrame:
    """Edges of a text file; blank lines and those that begin with # are passed over."""
    parts = F.split("value", r"\s+")
    lines = spark.read.text(path).where("trim(value) <> '' and not value like '#%'")
    return lines.select(parts[0].cast("long").alias("id1"), parts[1].cast("long").alias("id2"))


def edge_text_roundtrip(edges: DataFrame) -> DataFrame:
    path = f"{shared_folder(edges.sparkSession)}/edges"
    write_edge_text(edges, path)
    return read_edge_text(edges.sparkSession, path)


def partitioned_roundtrip(df: DataFrame, by: str) -> DataFrame:
    """Written in folders by a column, so that filters on it prune files."""
    path = f"{shared_folder(df.sparkSession)}/parts"
    df.write.partitionBy(by).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_bucketed(edges: DataFrame, name: str, by: str = "id1", buckets: int = 64) -> DataFrame:
    """A bucketed table: joins and folds by its key need no exchange of it."""
    edges.write.bucketBy(buckets, by).sortBy(by).mode("overwrite").format("parquet").saveAsTable(name)
    return edges.sparkSession.table(name)


def bucketed_roundtrip(edges: DataFrame, by: str, buckets: int) -> DataFrame:
    return write_bucketed(edges, f"roundgraph_edges_{uuid.uuid4().hex[:12]}", by, buckets)
