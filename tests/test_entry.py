"""The registered queries and their SQL agree on the smallest tables; a few each of the slower kinds."""

import math
import os
import re

import duckdb
import pytest

import __spark_entry__ as entry

SLOW = ("cc_order_", "pagerank_next_", "msf_order_edges_", "msf_order_weight_", "machines_", "kws_rmax_", "bfs_order_", "load_moments_")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def chosen():
    names, seen = [], set()
    for name in entry.oracle_sql():
        family = next((s for s in SLOW if name.startswith(s)), None)
        if family in seen and family is not None:
            continue
        seen.add(family)
        if not name.startswith("op"):
            names.append(name)
    return names


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from read_parquet('{small}/{t}.parquet')")
    return con


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else repr(round(v, 9) + 0.0)
    return str(v)


@pytest.mark.parametrize("name", chosen())
def test_query_agrees_with_sql(name, spark, small, duck):
    df = entry.queries()[name](spark, small)
    found = duck.execute(entry.oracle_sql()[name])
    columns = [d[0] for d in found.description]
    assert sorted(columns) == sorted(df.columns)
    theirs = sorted([plain(v) for v in row] for row in found.fetchall())
    ours = sorted([plain(r[c]) for c in columns] for r in df.collect())
    assert ours == theirs


def test_rows_only_queries(spark, small):
    queries = entry.queries()
    approx = queries["agg_approx_distinct"](spark, small).first()
    assert abs(approx.approx - approx.exact) <= 0.1 * approx.exact
    assert queries["stream_late_drop"](spark, small).where("day < '2000-01-01'").count() == 0
    assert queries["bucketed_edges_roundtrip"](spark, small).count() > 0
    rows = queries["secondary_sort"](spark, small).rdd.glom().collect()
    for part in rows:
        keys = [(r.id, r.tag) for r in part]
        assert keys == sorted(keys)


def test_entry(spark):
    assert entry.entry(spark).count() == 1000


def test_other_parts_do_not_need_the_optional_folder():
    root = os.path.dirname(entry.__file__)
    for folder, _, names in os.walk(f"{root}/roundgraph"):
        if "/llm" in folder:
            continue
        for n in names:
            if n.endswith(".py"):
                with open(f"{folder}/{n}") as f:
                    assert not re.search(r"\bllm\b|corpus_pipeline", f.read()), n
