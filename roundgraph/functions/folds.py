"""Decomposable folds: those whose value over a union follows from their values over its parts."""

from __future__ import annotations

import functools
import re
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.errors import AnalysisException
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


class NotDecomposable(ValueError):
    pass


#: Built-in aggregates with partial states of constant size.
DECOMPOSABLE = {
    "min", "max", "sum", "count", "count_if", "avg", "mean", "bool_and", "bool_or", "every", "some", "any",
    "min_by", "max_by", "bit_and", "bit_or", "bit_xor", "var_pop", "stddev_pop",
}
HOLISTIC = {"median", "percentile", "mode", "collect_list", "collect_set", "array_agg", "listagg", "string_agg", "percentile_cont", "percentile_disc"}

#: Words of the grammar that brackets may follow.
KEYWORDS = {"filter", "where", "and", "or", "not", "in", "case", "when", "then", "else", "between", "is", "like", "rlike", "as", "cast", "interval"}


@dataclass(frozen=True)
class Fold:
    """partial aggregates rows, merge aggregates partial states (column s), finish makes the value of a state."""

    partial: Callable[[Column], Column]
    merge: Callable[[Column], Column]
    finish: Callable[[Column], Column]


REGISTERED: dict[str, Fold] = {}


def register_fold(name: str, partial: Callable, merge: Callable, finish: Callable = lambda s: s) -> Fold:
    REGISTERED[name] = Fold(partial, merge, finish)
    return REGISTERED[name]


register_fold("mean", lambda x: F.struct(F.sum(x).alias("t"), F.count(x).alias("n")), lambda s: F.struct(F.sum(s["t"]).alias("t"), F.sum(s["n"]).alias("n")), lambda s: s["t"] / s["n"])
register_fold("spread", lambda x: F.struct(F.min(x).alias("lo"), F.max(x).alias("hi")), lambda s: F.struct(F.min(s["lo"]).alias("lo"), F.max(s["hi"]).alias("hi")), lambda s: s["hi"] - s["lo"])


def _is_distinct(fold: str | Column) -> bool:
    """Whether an aggregate is over distinct values, which a column doesn't show in its text."""
    if isinstance(fold, str):
        return re.search(r"\(\s*distinct\b", fold.lower()) is not None
    tree = fold._jc.node().toString()
    return re.search(r"\),true,(?:true|false),(?:true|false),Origin\(", tree) is not None


CALL = re.compile(r"(?<![\w.])([a-z_][a-z_0-9]*)\s*\(", re.I)


@functools.cache
def is_aggregate(name: str) -> bool | None:
    """Whether a function that the session knows is an aggregate; None for one that it doesn't know."""
    try:
        described = SparkSession.active().sql(f"DESCRIBE FUNCTION `{name}`").collect()
    except AnalysisException:
        return None
    owner = next((r[0] for r in described if r[0].startswith("Class:")), None)
    return None if owner is None else ".aggregate." in owner


def assert_decomposable(fold: str | Column) -> str | Column:
    """fold itself, or NotDecomposable if it needs a whole group at once.

    Every aggregate that is called has to be on the list of those with a state of constant size, in text and in
    columns alike; a function that Spark doesn't know may be anything and is turned down.
    """
    text = fold if isinstance(fold, str) else str(fold)
    calls = {c.lower() for c in CALL.findall(text)} - KEYWORDS
    if not isinstance(fold, str):
        calls -= {"column"}
    if _is_distinct(fold) or calls & HOLISTIC:
        raise NotDecomposable(f"{text}: its state grows with the group")
    known = calls & DECOMPOSABLE
    for name in calls - DECOMPOSABLE:
        if is_aggregate(name) is not False:
            raise NotDecomposable(f"{text}: {name} isn't known to be decomposable")
    if not known:
        raise NotDecomposable(f"{text}: none of {sorted(calls)} is a known decomposable aggregate")
    return fold


def filtered(fold: str, condition: str) -> str:
    """The fold with each of its aggregates over the rows for which condition holds as well."""
    out, at = [], 0
    for call in CALL.finditer(fold):
        if call[1].lower() not in DECOMPOSABLE or call.start() < at:
            continue
        end = closing(fold, call.end() - 1)
        own = re.compile(r"\s*filter\s*\(\s*where\b", re.I).match(fold, end + 1)
        if own:
            last = closing(fold, fold.index("(", end + 1))
            out.append(f"{fold[at : end + 1]} FILTER (WHERE ({fold[own.end() : last]}) AND {condition})")
            at = last + 1
        else:
            out.append(f"{fold[at : end + 1]} FILTER (WHERE {condition})")
            at = end + 1
    return "".join(out) + fold[at:]


def closing(text: str, opening: int) -> int:
    """Where the bracket that opens at ``opening`` closes; quoted brackets don't count."""
    depth, quote = 0, ""
    for i in range(opening, len(text)):
        c = text[i]
        if quote:
            quote = "" if c == quote else quote
        elif c in "'\"`":
            quote = c
        elif c == "(":
            depth += 1
        elif c == ")":
            depth -= 1
            if not depth:
                return i
    raise ValueError(f"brackets don't match in {text}")


def amin(payload: str, order: str) -> str:
    """Payload at the smallest order, ties by the payload itself."""
    return f"min(struct({order} as o, {payload} as x)).x"


def two_level(df, key: str, value: str, fold: Fold, salts: int = 16):
    """Fold by (key, salt), then by key: a hub's rows are shared among salts."""
    salted = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts)))
    first = salted.groupBy(key, "_salt").agg(fold.partial(F.col(value)).alias("s"))
    return first.groupBy(key).agg(fold.merge(F.col("s")).alias("s")).select(key, fold.finish(F.col("s")).alias(value))
