"""The two operators: a push join copies node values to edges, a pull join folds edges into nodes.

Expressions name the node table V and the edge table E.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..functions.folds import assert_decomposable, filtered
from ..plans.planner import choose_pull_plan, uses_nodes
from ..tables import column

Expression = str | Column


@dataclass
class Joined:
    """A lazy result; counters are read after its table has been computed once, and computed if it hasn't."""

    df: DataFrame
    observation: Observation | None = None
    names: tuple[str, ...] = ()
    _found: dict[str, int] = field(default_factory=dict)

    @property
    def counters(self) -> dict[str, int]:
        if self.observation is not None and not self._found:
            self.df.write.format("noop").mode("overwrite").save()
            self._found = {n: int(self.observation.get.get(n) or 0) for n in self.names}
        return self._found


def _counted(df: DataFrame, count: Mapping[str, Expression] | None) -> Joined:
    if not count:
        return Joined(df)
    seen = Observation()
    return Joined(df.observe(seen, *(F.count_if(column(c)).alias(n) for n, c in count.items())), seen, tuple(count))


def push_join(nodes: DataFrame, edges: DataFrame, on: str = "id1", select: Mapping[str, Expression] | None = None, where: Expression | None = None, count: Mapping[str, Expression] | None = None) -> Joined:
    """(id1, id2, select...) of each edge with its node at ``on``; ``where`` drops edges before they are sent,
    ``count`` counts rows of the result. The node side, one row for each key, is the one that a merge buffers."""
    joined = edges.alias("E").join(nodes.alias("V"), F.col(f"E.{on}") == F.col("V.id"))
    if where is not None:
        joined = joined.where(column(where))
    out = joined.select("E.id1", "E.id2", *(column(e).alias(n) for n, e in (select or {}).items()))
    return _counted(out, count)


def pull_join(nodes: DataFrame, edges: DataFrame, on: str = "id1", aggs: Mapping[str, Expression] | None = None, keep: tuple[str, ...] = (), edge_filter: Expression | None = None, having: Expression | None = None, count: Mapping[str, Expression] | None = None, plan: str = "auto") -> Joined:
    """(id, keep..., aggs...) of each node, folded over its edges at ``on``; nodes without edges stay, with the
    fold of nothing. ``edge_filter`` drops edges before the fold, ``having`` nodes after it. All plans give the same
    result; one that can't carry out a fold or filter raises ValueError."""
    aggs = dict(aggs or {})
    for fold in aggs.values():
        assert_decomposable(fold)
    how = choose_pull_plan(aggs, edge_filter, plan)
    if how == "tagged_scan":
        from .scan import tagged_pull

        out = tagged_pull(nodes, edges, on, aggs, keep, edge_filter)
    else:
        out = {"eager": _eager, "join_fold": _join_fold, "union_tag": _union_tag}[how](nodes, edges, on, aggs, keep, edge_filter)
    if having is not None:
        out = out.where(column(having))
    return _counted(out, count)


def _is_count(fold: Expression) -> bool:
    return (fold if isinstance(fold, str) else str(fold)).strip().lower().startswith(("count", "column<'count"))


def _zeros(aggs: Mapping[str, Expression]) -> list[Column]:
    return [F.coalesce(F.col(n), F.lit(0)).cast("long").alias(n) if _is_count(f) else F.col(n) for n, f in aggs.items()]


def _eager(nodes, edges, on, aggs, keep, edge_filter) -> DataFrame:
    rows = edges.alias("E")
    if edge_filter is not None:
        rows = rows.where(column(edge_filter))
    folded = rows.groupBy(F.col(f"E.{on}").alias("id")).agg(*(column(f).alias(n) for n, f in aggs.items()))
    return nodes.select("id", *keep).join(folded, "id", "left").select("id", *keep, *_zeros(aggs))


def _join_fold(nodes, edges, on, aggs, keep, edge_filter) -> DataFrame:
    """Each edge meets its node; the node's kept columns come through the fold, so nodes without edges alone are joined again."""
    rows = nodes.alias("V").join(edges.alias("E").withColumn("__edge", F.lit(True)), F.col(f"E.{on}") == F.col("V.id"), "left")
    there = F.col("__edge").isNotNull()
    if edge_filter is not None:
        there = there & F.coalesce(column(edge_filter), F.lit(False))
    texts = all(isinstance(f, str) for f in aggs.values())
    if not texts:
        return _join_fold_columns(nodes, edges, on, aggs, keep, edge_filter)
    rows = rows.withColumn("__there", there)
    folds = [F.expr(filtered(f, "`__there`")).alias(n) for n, f in aggs.items()]
    carried = [F.any_value(F.col(f"V.{c}")).alias(c) for c in keep]
    return rows.groupBy(F.col("V.id").alias("id")).agg(*carried, *folds).select("id", *keep, *_zeros(aggs))


def _join_fold_columns(nodes, edges, on, aggs, keep, edge_filter) -> DataFrame:
    """The same for folds that are columns, which can't be given a filter: nodes without edges come in afterwards."""
    rows = edges.alias("E").join(nodes.alias("V"), F.col(f"E.{on}") == F.col("V.id"))
    if edge_filter is not None:
        rows = rows.where(column(edge_filter))
    folded = rows.groupBy(F.col("V.id").alias("id")).agg(*(column(f).alias(n) for n, f in aggs.items()))
    return nodes.select("id", *keep).join(folded, "id", "left").select("id", *keep, *_zeros(aggs))


def _union_tag(nodes, edges, on, aggs, keep, edge_filter) -> DataFrame:
    """One exchange and no join: node rows without edge values and edge rows without node values meet by id. Folds
    pass node rows over."""
    if any(not isinstance(f, str) or uses_nodes(f) for f in aggs.values()) or (edge_filter is not None and uses_nodes(edge_filter)):
        raise ValueError("union_tag takes folds as text, and reads edge columns only")
    rows = edges.alias("E")
    if edge_filter is not None:
        rows = rows.where(column(edge_filter))
    values = [c for c in edges.columns if c != on]
    tagged = nodes.select("id", *(F.col(c).alias(f"v_{c}") for c in keep), *(F.lit(None).cast(edges.schema[c].dataType).alias(c) for c in values), F.lit(True).alias("is_node"))
    sent = rows.select(F.col(f"E.{on}").alias("id"), *(F.lit(None).cast(nodes.schema[c].dataType).alias(f"v_{c}") for c in keep), *(f"E.{c}" for c in values), F.lit(False).alias("is_node"))
    every = tagged.unionByName(sent).withColumnRenamed("id", "key").alias("E")
    folds = [F.expr(filtered(f.replace(f"E.{on}", "E.key"), "NOT E.is_node")).alias(n) for n, f in aggs.items()]
    kept = [F.any_value(F.col(f"v_{c}"), F.lit(True)).alias(c) for c in keep]
    out = every.groupBy(F.col("E.key").alias("id")).agg(F.bool_or("E.is_node").alias("__known"), *kept, *folds)
    return out.where("__known").select("id", *keep, *_zeros(aggs))
