"""How a pull join is carried out, chosen before Catalyst sees it."""

from __future__ import annotations

import re

from pyspark.sql import Column

PLANS = ("eager", "join_fold", "union_tag", "tagged_scan")


def uses_nodes(expression: str | Column) -> bool:
    text = expression if isinstance(expression, str) else str(expression)
    return re.search(r"\bV\s*\.", text) is not None


def choose_pull_plan(aggs: dict, edge_filter=None, asked: str = "auto") -> str:
    """eager: folds that read edge columns only are aggregated by key before the nodes come in, so that each
    task sends a row for each key at most. join_fold: anything else; the node's one row is the buffered side."""
    if asked != "auto":
        if asked not in PLANS:
            raise ValueError(f"{asked} is none of {PLANS}")
        return asked
    mixed = any(uses_nodes(a) for a in aggs.values()) or (edge_filter is not None and uses_nodes(edge_filter))
    return "join_fold" if mixed else "eager"
