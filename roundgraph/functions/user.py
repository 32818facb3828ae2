"""User code: scalar, grouped, cogrouped and Arrow maps, an aggregate, and a table function."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .folds import Fold


def token_match(word: str):
    """Whether a text holds the word as a token: an Arrow-batched scalar function."""

    @F.pandas_udf("boolean")
    def match(texts: pd.Series) -> pd.Series:
        return texts.str.lower().str.split(r"[^a-z0-9]+", regex=True).map(lambda t: word in t if isinstance(t, list) else False)

    return match


def edge_pairs():
    """Table function: the pairs a < b of an array of keys; sized for baskets, which are short."""

    @F.udtf(returnType="a: bigint, b: bigint")
    class EdgePairs:
        def eval(self, keys: list):
            known = sorted(set(keys or ()))
            for i, a in enumerate(known):
                for b in known[i + 1 :]:
                    yield a, b

    return EdgePairs


def registered_fold(df: DataFrame, key: str, value: str, fold: Fold) -> DataFrame:
    """A registered fold in two steps, partial states by a spread key first."""
    from .folds import two_level

    return two_level(df.select(key, value), key, value, fold)


def out_degrees_by_scan(edges: DataFrame) -> DataFrame:
    """(id, degree) by an Arrow map over sorted rows, one counter held."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, n = None, 0
        for batch in batches:
            out = ([], [])
            for k in batch.column(0).to_pylist():
                if k != key:
                    if key is not None:
                        out[0].append(key)
                        out[1].append(n)
                    key, n = k, 0
                n += 1
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], ["id", "degree"])
        if key is not None:
            yield pa.RecordBatch.from_arrays([pa.array([key], pa.int64()), pa.array([n], pa.int64())], ["id", "degree"])

    return edges.select("id1").repartition(F.col("id1")).sortWithinPartitions("id1").mapInArrow(run, "id long, degree long")
