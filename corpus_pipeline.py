"""A training corpus from raw documents: classify, deduplicate, decontaminate, redact, pack.

Each stage takes (spark, docs, sf_dir) and works on all rows that the one before it kept; all but the last
return the columns of documents. ``run`` writes each stage's rows to the shared checkpoint folder and reads
them again for the next, so a lost executor costs its tasks alone.

Null doc_ids and texts pass every filter by the operators' own rules: a null text is an empty one, which is
kept, has one copy kept, is never contaminated, holds no personal data and is packed as its end id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from roundgraph.llm import decontamination, near_duplicates, packing, pii, quality
from roundgraph.llm.common import stored

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, fitted to docs by weak labels, doesn't reject."""
    return quality.kept_documents(docs.select(COLUMNS))


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each group of near duplicates."""
    return near_duplicates.deduplicated(docs.select(COLUMNS))


def keep_uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no window of a benchmark item."""
    return decontamination.decontaminated(docs.select(COLUMNS), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data in their texts replaced by its kind and n_chars made to fit."""
    return pii.redacted(docs.select(COLUMNS))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their places in sequences of at most 2048 token ids."""
    packed = packing.packed_digests(docs)
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [
    ("quality classifier", keep_quality),
    ("n-gram Jaccard join", keep_one_of_each_group),
    ("benchmark decontamination", keep_uncontaminated),
    ("PII", redact_personal_data),
    ("best-fit packing", pack),
]

#: Trained models, signatures and token ids are beyond SQL: tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (_, stage) in enumerate(STAGES, 1):
        docs = stage(spark, docs, sf_dir)
        if number < len(STAGES):
            docs = stored(docs, f"stage{number}")
    return docs
