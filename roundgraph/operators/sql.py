"""Text form: SELECT ... FROM nodes PUSH|PULL JOIN edges ON V.id = E.id1 [AND ...] [WHERE ...] [COUNT ... AS n, ...].

What follows AND chooses edges before they are sent or folded; WHERE chooses rows of the result, which are edges
after a push and nodes after a pull. The clauses are cut out here; every expression in them is parsed by Spark.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from .joins import Joined, pull_join, push_join

SHAPE = re.compile(
    r"\s*SELECT\s+(?P<select>.+?)\s+FROM\s+(?P<nodes>\w+)(?:\s+V)?\s+(?P<kind>PUSH|PULL)\s+JOIN\s+(?P<edges>\w+)(?:\s+E)?"
    r"\s+ON\s+V\.id\s*=\s*E\.(?P<end>id[12])(?:\s+AND\s+(?P<on>.+?))?(?:\s+WHERE\s+(?P<where>.+?))?(?:\s+COUNT\s+(?P<count>.+?))?\s*;?\s*",
    re.I | re.S,
)


def _items(text: str) -> list[str]:
    """Split at commas outside brackets and quotes."""
    parts, depth, quote, start = [], 0, "", 0
    for i, c in enumerate(text):
        if quote:
            quote = "" if c == quote else quote
        elif c in "'\"`":
            quote = c
        elif c in "()":
            depth += 1 if c == "(" else -1
        elif c == "," and not depth:
            parts.append(text[start:i].strip())
            start = i + 1
    return [*parts, text[start:].strip()]


def graph_sql(text: str, **tables: DataFrame) -> Joined:
    match = SHAPE.fullmatch(text)
    if not match:
        raise ValueError("expected SELECT .. FROM v PUSH|PULL JOIN e ON V.id = E.id1 [AND ..] [WHERE ..] [COUNT .. AS ..]")
    outputs, kept = {}, []
    for item in _items(match["select"]):
        named = re.fullmatch(r"(.+?)\s+AS\s+(\w+)", item, re.I | re.S)
        if named:
            outputs[named[2]] = named[1]
        elif re.fullmatch(r"(V\.id|E\.id[12])", item, re.I):
            continue
        elif column := re.fullmatch(r"V\.(\w+)", item, re.I):
            kept.append(column[1])
        else:
            raise ValueError(f"{item} needs AS and a name")
    nodes, edges = tables[match["nodes"]], tables[match["edges"]]
    count = {}
    for item in _items(match["count"]) if match["count"] else ():
        named = re.fullmatch(r"(.+?)\s+AS\s+(\w+)", item, re.I | re.S)
        if not named:
            raise ValueError(f"COUNT {item} needs AS and a name")
        count[named[2]] = named[1]
    if match["kind"].upper() == "PUSH":
        chosen = " AND ".join(f"({c})" for c in (match["on"], match["where"]) if c) or None
        return push_join(nodes, edges, match["end"], {**{k: f"V.{k}" for k in kept}, **outputs}, chosen, count)
    return pull_join(nodes, edges, match["end"], outputs, tuple(kept), match["on"], match["where"], count)
