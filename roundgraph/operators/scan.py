"""Reference strategy: one scan over tagged rows, the node record first, then its edges one by one.

It holds one node record and one running state, whatever the degree; the native plans are faster. Columns keep
their own types. Node ids are unique; a fold reads one edge column.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import DecimalType, DoubleType, FloatType, IntegralType, LongType, StructField, StructType

from ..plans.planner import uses_nodes
from ..tables import column


def _tagged(nodes: DataFrame, edges: DataFrame, on: str, held: list[str], sent: list[str], edge_filter: str | Column | None = None) -> DataFrame:
    """(key, tag, held node columns..., sent edge columns...), node rows (tag 0) first."""
    rows = edges.alias("E")
    if edge_filter is not None:
        if uses_nodes(edge_filter):
            raise ValueError("the scan filters edges by their own columns only")
        rows = rows.where(column(edge_filter))
    none = lambda schema, names, mark: [F.lit(None).cast(schema[c].dataType).alias(f"{mark}{c}") for c in names]
    first = nodes.select(F.col("id").alias("key"), F.lit(0).alias("tag"), *(F.col(c).alias(f"v_{c}") for c in held), *none(edges.schema, sent, "e_"))
    then = rows.select(F.col(f"E.{on}").alias("key"), F.lit(1).alias("tag"), *none(nodes.schema, held, "v_"), *(F.col(f"E.{c}").alias(f"e_{c}") for c in sent))
    return first.union(then).repartition(F.col("key")).sortWithinPartitions("key", "tag")


def tagged_push(nodes: DataFrame, edges: DataFrame, on: str = "id1", value: str = "x") -> DataFrame:
    """(id1, id2, value): the node's value, of whatever type, on each of its edges."""
    other = "id2" if on == "id1" else "id1"
    shape = StructType([StructField(on, edges.schema[on].dataType), StructField(other, edges.schema[other].dataType), StructField(value, nodes.schema[value].dataType)])
    arrow = to_arrow_schema(shape)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        node, held, known = None, None, False
        for batch in batches:
            out: tuple[list, list, list] = ([], [], [])
            for key, tag, x, end in zip(*(batch.column(i).to_pylist() for i in range(4))):
                if tag == 0:
                    node, held, known = key, x, True
                elif known and key == node:
                    for target, v in zip(out, (key, end, held)):
                        target.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(out, arrow)], schema=arrow)

    return _tagged(nodes, edges, on, [value], [other]).mapInArrow(run, shape).select("id1", "id2", value)


FOLDS: dict[str, Callable] = {"min": min, "max": max, "sum": lambda a, b: a + b, "count": lambda a, b: a + 1}


def _sum_type(kind):
    if isinstance(kind, IntegralType):
        return LongType()
    if isinstance(kind, (FloatType, DoubleType)):
        return DoubleType()
    if isinstance(kind, DecimalType):
        return DecimalType(min(38, kind.precision + 10), kind.scale)
    raise ValueError(f"the scan can't add up {kind.simpleString()}")


def tagged_pull(nodes: DataFrame, edges: DataFrame, on: str, aggs: dict[str, str], keep: tuple[str, ...] = (), edge_filter: str | Column | None = None) -> DataFrame:
    """Folds min, max, sum and count of an edge column, and count(*), in one scan; anything else raises ValueError."""
    kinds: dict[str, tuple[str, str | None]] = {}
    for name, fold in aggs.items():
        match = re.fullmatch(r"\s*(min|max|sum|count)\s*\(\s*(?:E\.(\w+)|(\*))\s*\)\s*", str(fold))
        if not match or (match[3] and match[1] != "count") or (match[2] and match[2] not in edges.columns):
            raise ValueError(f"the scan doesn't know {fold}")
        kinds[name] = (match[1], match[2])
    sent = sorted({c for _, c in kinds.values() if c})
    result = {n: LongType() if k == "count" else _sum_type(edges.schema[c].dataType) if k == "sum" else edges.schema[c].dataType for n, (k, c) in kinds.items()}
    shape = StructType([StructField("id", nodes.schema["id"].dataType), *(nodes.schema[c] for c in keep), *(StructField(n, t) for n, t in result.items())])
    arrow = to_arrow_schema(shape)
    plan = [(n, k, None if c is None else 2 + len(keep) + sent.index(c)) for n, (k, c) in kinds.items()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        node, kept, state, known = None, (), {}, False

        def close(out: list[list]) -> None:
            if known:
                for target, v in zip(out, (node, *kept, *(state.get(n, 0 if k == "count" else None) for n, k, _ in plan))):
                    target.append(v)

        def batch_of(out: list[list]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(out, arrow)], schema=arrow)

        for batch in batches:
            out: list[list] = [[] for _ in arrow]
            for row in zip(*(batch.column(i).to_pylist() for i in range(batch.num_columns))):
                if row[1] == 0:
                    close(out)
                    node, kept, state, known = row[0], row[2 : 2 + len(keep)], {}, True
                elif known and row[0] == node:
                    for n, k, at in plan:
                        x = 1 if at is None else row[at]
                        if x is not None:
                            state[n] = FOLDS[k](state[n], x) if n in state else 1 if k == "count" else x
            yield batch_of(out)
        out = [[] for _ in arrow]
        close(out)
        yield batch_of(out)

    return _tagged(nodes, edges, on, list(keep), sent, edge_filter).mapInArrow(run, shape)
