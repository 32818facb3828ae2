"""Registered queries of the surface: relational catalog, streams and user code."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..baselines.forests import msf_one_round
from ..baselines.generic import load_and_join
from ..functions import folds, user
from ..relational import catalog
from ..sources.derive import GRAPHS, table
from ..streaming import events
from . import oracle_graphs as o

QUERIES = dict(catalog.QUERIES)
ORACLES = dict(catalog.ORACLES)


def add(name, query, oracle=None):
    QUERIES[name] = query
    if oracle is not None:
        ORACLES[name] = oracle


add("stream_tumbling", events.tumbling, "SELECT CAST(ts AS DATE) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
add("stream_sliding", events.sliding, "SELECT CAST(d AS DATE) AS day, count(*) AS n FROM (SELECT CAST(ts AS DATE) AS d FROM events UNION ALL SELECT CAST(ts AS DATE) - 1 FROM events) GROUP BY 1")
add(
    "stream_session",
    events.sessions,
    """SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM
       (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS f FROM events)) GROUP BY user_id, s""",
)
add("stream_dedup", events.first_of_each, "SELECT DISTINCT user_id, event_type FROM events")
add("stream_stateful_chain", events.stateful_chain, f"SELECT a AS id1, b AS id2 FROM ({o._CHAIN}) WHERE b IS NOT NULL")
add("stream_user_state", events.last_event_state, "SELECT user_id, count(*) AS events, max(event_id) AS last_id FROM events GROUP BY 1")
add("stream_components_merge", events.components_merge, "SELECT id, min(id) OVER (PARTITION BY u) AS p FROM (SELECT event_id*2 AS id, user_id AS u FROM events UNION ALL SELECT DISTINCT user_id*2+1, user_id FROM events)")
add("stream_late_drop", events.late_rows)

add("udf_pandas_scalar", lambda s, d: table(s, d, "part").where(user.token_match("anvil")("p_name")).select("p_partkey"), "SELECT p_partkey FROM part WHERE list_contains(string_split(lower(p_name), ' '), 'anvil')")
add("udf_grouped_map_msf", lambda s, d: msf_one_round(GRAPHS["supp"](s, d), 2), o.forest("supp"))
add(
    "udf_cogroup_join",
    lambda s, d: (lambda g: load_and_join(g.nodes.select("id", F.pmod("id", F.lit(97)).alias("x")), g.edges.select("id1", "id2"), "x", "long"))(GRAPHS["rare"](s, d)),
    f"WITH {o.graph('rare')} SELECT id2, id1 % 97 AS x FROM e",
)
add("udf_arrow_map_scan", lambda s, d: user.out_degrees_by_scan(GRAPHS["trade"](s, d).edges), f"WITH {o.graph('trade')} SELECT id1 AS id, count(*) AS degree FROM e GROUP BY 1")
add("udaf_registered_fold", lambda s, d: user.registered_fold(table(s, d, "lineitem"), "l_suppkey", "l_quantity", folds.REGISTERED["spread"]).select("l_suppkey", F.col("l_quantity").alias("spread")), "SELECT l_suppkey, max(l_quantity) - min(l_quantity) AS spread FROM lineitem GROUP BY 1")
add(
    "udtf_edge_pairs",
    lambda s, d: table(s, d, "lineitem").groupBy("l_orderkey").agg(F.collect_set("l_partkey").alias("keys")).lateralJoin(user.edge_pairs()(F.col("keys").outer())).groupBy("a", "b").agg(F.count("*").alias("orders")),
    "SELECT x.l_partkey AS a, y.l_partkey AS b, count(DISTINCT x.l_orderkey) AS orders FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey GROUP BY 1, 2",
)
