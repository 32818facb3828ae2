"""The relational surface around the graph methods: one registered query for each construct, with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources import formats
from ..sources.derive import GRAPHS, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


class Tables:
    """Tables of a folder by name: t.orders."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return table(self.spark, self.sf_dir, name)


def add(name: str, query: Callable[[Tables], DataFrame], oracle: str | None = None) -> None:
    QUERIES[name] = lambda spark, sf_dir: query(Tables(spark, sf_dir))
    if oracle is not None:
        ORACLES[name] = oracle


def edges_of(t: Tables, name: str) -> DataFrame:
    return GRAPHS[name](t.spark, t.sf_dir).edges.select("id1", "id2").where("id1 < id2")


D2 = "CAST(l_extendedprice AS DECIMAL(18,2))"

# sources and sinks
add("scan_parquet_pruned", lambda t: t.lineitem.where("l_quantity >= 49").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 49")
for fmt in ("csv", "json", "orc"):
    add(f"scan_{fmt}_roundtrip", lambda t, f=fmt: formats.roundtrip(t.nation, f), "SELECT n_nationkey, n_name, n_regionkey FROM nation")
add("edge_text_roundtrip", lambda t: formats.edge_text_roundtrip(edges_of(t, "rare")), "SELECT l_orderkey*2 AS id1, l_partkey*2+1 AS id2 FROM lineitem WHERE l_quantity >= 48 AND l_returnflag = 'R' AND l_orderkey*2 < l_partkey*2+1 GROUP BY 1, 2 UNION SELECT l_partkey*2+1, l_orderkey*2 FROM lineitem WHERE l_quantity >= 48 AND l_returnflag = 'R' AND l_orderkey*2 > l_partkey*2+1")
add("partitioned_sink_roundtrip", lambda t: formats.partitioned_roundtrip(t.orders.select("o_orderkey", "o_orderstatus"), "o_orderstatus").where("o_orderstatus = 'F'"), "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderstatus = 'F'")
add("bucketed_edges_roundtrip", lambda t: formats.bucketed_roundtrip(edges_of(t, "rare"), "id1", 4))

# projection and filters
add(
    "project_case",
    lambda t: t.orders.select("o_orderkey", F.when(F.col("o_totalprice") > 300000, "high").when(F.col("o_totalprice") > 100000, "middle").otherwise("low").alias("band")),
    "SELECT o_orderkey, CASE WHEN o_totalprice > 300000 THEN 'high' WHEN o_totalprice > 100000 THEN 'middle' ELSE 'low' END AS band FROM orders",
)
add(
    "filter_predicates",
    lambda t: t.part.where(F.col("p_size").between(5, 20) & F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#1", "Brand#2") & (F.col("p_name").like("%a%") | F.col("p_type").rlike("^[A-M]"))).select("p_partkey"),
    "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#1', 'Brand#2') AND (p_name LIKE '%a%' OR regexp_matches(p_type, '^[A-M]'))",
)
add(
    "null_safe_compare",
    lambda t: t.orders.join(t.lineitem.select("l_orderkey").distinct(), F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.col("l_orderkey").eqNullSafe(F.col("o_orderkey")).alias("same")),
    "SELECT o_orderkey, l_orderkey IS NOT DISTINCT FROM o_orderkey AS same FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) ON o_orderkey = l_orderkey",
)

# joins
THREE = "SELECT n_name, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name"
for hint, name in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("merge", "sort_merge")):
    add(
        f"join_{name}",
        lambda t, h=hint: t.orders.join(t.customer.hint(h), F.col("o_custkey") == F.col("c_custkey")).join(t.nation.hint(h), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("orders")),
        THREE,
    )
LINES = "(SELECT DISTINCT l_orderkey FROM lineitem WHERE l_quantity >= 45)"


def lines(t: Tables) -> DataFrame:
    return t.lineitem.where("l_quantity >= 45").select("l_orderkey").distinct()


for how, word in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    add(f"join_{how}", lambda t, h=how: t.orders.where("o_orderstatus = 'F'").join(lines(t), F.col("o_orderkey") == F.col("l_orderkey"), h).select("o_orderkey", "l_orderkey"), f"SELECT o_orderkey, l_orderkey FROM (SELECT * FROM orders WHERE o_orderstatus = 'F') {word} JOIN {LINES} ON o_orderkey = l_orderkey")
add("join_semi", lambda t: t.orders.join(t.lineitem, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
add("join_anti", lambda t: t.orders.join(t.lineitem, F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
add("join_cross", lambda t: t.region.select("r_name").crossJoin(t.nation.select("n_name")), "SELECT r_name, n_name FROM region CROSS JOIN nation")
add(
    "join_theta",
    lambda t: (lambda a, b: a.join(b, F.col("a.n_nationkey") < F.col("b.n_nationkey")).select(F.col("a.n_name").alias("left_name"), F.col("b.n_name").alias("right_name")))(t.nation.alias("a"), t.nation.alias("b")),
    "SELECT a.n_name AS left_name, b.n_name AS right_name FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey",
)
add(
    "join_interval",
    lambda t: t.events.where("event_type = 'error'").select("user_id", F.col("ts").alias("at")).join(t.events, "user_id").where("ts > at and ts <= at + interval 6 hours").groupBy("event_type").agg(F.count("*").alias("n")),
    "SELECT e.event_type, count(*) AS n FROM events x JOIN events e ON e.user_id = x.user_id AND e.ts > x.ts AND e.ts <= x.ts + INTERVAL 6 HOUR WHERE x.event_type = 'error' GROUP BY 1",
)


def price_bands(t: Tables) -> DataFrame:
    """A range join with bounds put on a grid, so that it is an equi-join on the grid cell and a filter."""
    width, bands = 100.0, t.spark.range(0, 20).select(F.col("id").alias("band"), (F.col("id") * 150.0).alias("lo"), (F.col("id") * 150.0 + 180.0).alias("hi"))
    cells = bands.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    parts = t.part.withColumn("cell", F.floor(F.col("p_retailprice") / width))
    return parts.join(F.broadcast(cells), "cell").where("p_retailprice >= lo and p_retailprice < hi").groupBy("band").agg(F.count("*").alias("parts"))


add("join_range", price_bands, "SELECT band, count(*) AS parts FROM part JOIN (SELECT range AS band, range * 150.0 AS lo, range * 150.0 + 180.0 AS hi FROM range(20)) ON p_retailprice >= lo AND p_retailprice < hi GROUP BY band")


def last_view(t: Tables) -> DataFrame:
    """An as-of join without a join: the last view rides along each user's events in time order."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    seen = t.events.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w))
    return seen.where("event_type = 'purchase'").select("event_id", "view_id")


add(
    "join_asof",
    last_view,
    """SELECT p.event_id, (SELECT max_by(v.event_id, struct_pack(a := v.ts, b := v.event_id)) FROM events v WHERE v.user_id = p.user_id AND v.event_type = 'view' AND (v.ts < p.ts OR (v.ts = p.ts AND v.event_id < p.event_id))) AS view_id
       FROM events p WHERE p.event_type = 'purchase'""",
)
add(
    "self_join_pairs",
    lambda t: GRAPHS["coorder"](t.spark, t.sf_dir).edges.where("id1 < id2").select("id1", "id2", F.col("w").cast("long").alias("orders")).where("w >= 2"),
    "SELECT x.l_partkey AS id1, y.l_partkey AS id2, count(DISTINCT x.l_orderkey) AS orders FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey GROUP BY 1, 2 HAVING count(DISTINCT x.l_orderkey) >= 2",
)
add(
    "dangling_edges",
    lambda t: t.lineitem.select(F.col("l_orderkey").alias("id1"), F.col("l_partkey").alias("id2")).join(t.orders.where("o_orderstatus = 'F'"), F.col("id1") == F.col("o_orderkey"), "left_anti").distinct(),
    "SELECT DISTINCT l_orderkey AS id1, l_partkey AS id2 FROM lineitem WHERE l_orderkey NOT IN (SELECT o_orderkey FROM orders WHERE o_orderstatus = 'F')",
)

# aggregation
add("agg_hash", lambda t: t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(F.expr(D2)).cast("double").alias("price"), F.max("l_quantity").alias("most")), f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum({D2}) AS DOUBLE) AS price, max(l_quantity) AS most FROM lineitem GROUP BY 1, 2")
add("agg_sort_struct", lambda t: t.orders.groupBy("o_custkey").agg(F.min(F.struct("o_orderdate", "o_orderkey")).alias("m")).select("o_custkey", F.col("m.o_orderkey").alias("first_order")), "SELECT o_custkey, min(struct_pack(a := o_orderdate, b := o_orderkey)).b AS first_order FROM orders GROUP BY 1")
add("agg_distinct", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
add("agg_filter", lambda t: t.orders.groupBy("o_orderpriority").agg(F.expr("count(*) FILTER (WHERE o_orderstatus = 'F')").alias("closed"), F.count("*").alias("n")), "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS closed, count(*) AS n FROM orders GROUP BY 1")
add("agg_min_by", lambda t: t.part.groupBy("p_brand").agg(F.min_by("p_partkey", F.struct("p_retailprice", "p_partkey")).alias("cheapest"), F.max_by("p_partkey", F.struct("p_retailprice", "p_partkey")).alias("dearest")), "SELECT p_brand, min_by(p_partkey, struct_pack(a := p_retailprice, b := p_partkey)) AS cheapest, max_by(p_partkey, struct_pack(a := p_retailprice, b := p_partkey)) AS dearest FROM part GROUP BY 1")
add("agg_bool", lambda t: t.lineitem.groupBy("l_orderkey").agg(F.bool_and(F.col("l_quantity") > 5).alias("all_large"), F.bool_or(F.col("l_returnflag") == "R").alias("any_back")), "SELECT l_orderkey, bool_and(l_quantity > 5) AS all_large, bool_or(l_returnflag = 'R') AS any_back FROM lineitem GROUP BY 1")
add("agg_collect_sorted", lambda t: t.nation.groupBy("n_regionkey").agg(F.concat_ws(",", F.sort_array(F.collect_set("n_name"))).alias("names")), "SELECT n_regionkey, string_agg(DISTINCT n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
SEGMENT = "orders JOIN customer ON o_custkey = c_custkey"


def segments(t: Tables) -> DataFrame:
    return t.orders.join(t.customer, F.col("o_custkey") == F.col("c_custkey"))


add("agg_rollup", lambda t: segments(t).rollup("c_mktsegment", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level")), f"SELECT c_mktsegment, o_orderpriority, count(*) AS n, CAST(grouping(c_mktsegment, o_orderpriority) AS BIGINT) AS level FROM {SEGMENT} GROUP BY ROLLUP (c_mktsegment, o_orderpriority)")
add("agg_cube", lambda t: segments(t).cube("c_mktsegment", "o_orderstatus").agg(F.count("*").alias("n")), f"SELECT c_mktsegment, o_orderstatus, count(*) AS n FROM {SEGMENT} GROUP BY CUBE (c_mktsegment, o_orderstatus)")
add(
    "agg_grouping_sets",
    lambda t: t.spark.sql("SELECT c_mktsegment, o_orderstatus, count(*) AS n FROM {x} GROUP BY GROUPING SETS ((c_mktsegment), (o_orderstatus), ())", x=segments(t)),
    f"SELECT c_mktsegment, o_orderstatus, count(*) AS n FROM {SEGMENT} GROUP BY GROUPING SETS ((c_mktsegment), (o_orderstatus), ())",
)
add("agg_pivot", lambda t: t.orders.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0), "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS \"F\", count(*) FILTER (WHERE o_orderstatus = 'O') AS \"O\", count(*) FILTER (WHERE o_orderstatus = 'P') AS \"P\" FROM orders GROUP BY 1")
add("agg_approx_distinct", lambda t: t.lineitem.agg(F.approx_count_distinct("l_partkey", 0.02).alias("approx"), F.countDistinct("l_partkey").alias("exact")))
add("agg_percentile_approx", lambda t: t.lineitem.agg(F.percentile_approx("l_extendedprice", 0.5, 10000).alias("approx"), F.expr("percentile(l_extendedprice, 0.5)").alias("exact")))
add("agg_hll_sketch", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.hll_sketch_agg("l_suppkey").alias("k")).agg(F.hll_sketch_estimate(F.hll_union_agg("k")).alias("approx")))

# windows


def by_user():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


def by_size():
    return W.partitionBy("p_brand").orderBy("p_size")


SQL_USER = "OVER (PARTITION BY user_id ORDER BY ts, event_id"
add("win_row_number", lambda t: t.events.select("event_id", F.row_number().over(by_user()).cast("long").alias("n")), f"SELECT event_id, row_number() {SQL_USER}) AS n FROM events")
add("win_rank", lambda t: t.part.select("p_partkey", F.rank().over(by_size()).cast("long").alias("n")), "SELECT p_partkey, rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS n FROM part")
add("win_dense_rank", lambda t: t.part.select("p_partkey", F.dense_rank().over(by_size()).cast("long").alias("n")), "SELECT p_partkey, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS n FROM part")
add("win_ntile", lambda t: t.events.select("event_id", F.ntile(4).over(by_user()).cast("long").alias("n")), f"SELECT event_id, ntile(4) {SQL_USER}) AS n FROM events")
add("win_lag_lead", lambda t: t.events.select("event_id", F.lag("event_id").over(by_user()).alias("before"), F.lead("event_id", 2).over(by_user()).alias("after")), f"SELECT event_id, lag(event_id) {SQL_USER}) AS before, lead(event_id, 2) {SQL_USER}) AS after FROM events")
add("win_rows_frame", lambda t: t.events.select("event_id", F.max("event_id").over(by_user().rowsBetween(-3, 0)).alias("most")), f"SELECT event_id, max(event_id) {SQL_USER} ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS most FROM events")
add(
    "win_range_frame",
    lambda t: t.orders.select("o_orderkey", F.count("*").over(W.partitionBy("o_custkey").orderBy(F.unix_date(F.to_date("o_orderdate"))).rangeBetween(-90, 0)).alias("n")),
    "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS n FROM orders",
)
add(
    "win_first_last",
    lambda t: t.events.select("event_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), True).over(by_user()).alias("last_view"), F.first("event_id").over(by_user()).alias("first_id")),
    f"SELECT event_id, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) {SQL_USER}) AS last_view, first_value(event_id) {SQL_USER}) AS first_id FROM events",
)


def sessions(t: Tables) -> DataFrame:
    gap = t.events.withColumn("fresh", F.when(F.col("ts") <= F.lag("ts").over(by_user()) + F.expr("interval 6 hours"), 0).otherwise(1))
    numbered = gap.withColumn("session", F.sum("fresh").over(by_user()))
    return numbered.groupBy("user_id", "session").agg(F.count("*").alias("events"))


add("win_sessionize", sessions, f"SELECT user_id, CAST(s AS BIGINT) AS session, count(*) AS events FROM (SELECT user_id, sum(f) {SQL_USER}) AS s FROM (SELECT *, CASE WHEN ts <= lag(ts) {SQL_USER}) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS f FROM events)) GROUP BY 1, 2")

# sorting
add("sort_multi", lambda t: t.part.orderBy(F.desc("p_size"), "p_brand", "p_partkey").limit(50).select("p_partkey", "p_size"), "SELECT p_partkey, p_size FROM part ORDER BY p_size DESC, p_brand, p_partkey LIMIT 50")
add("topk_rank", lambda t: t.orders.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
add("topk_per_group", lambda t: t.orders.withColumn("n", F.row_number().over(W.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("n <= 3").select("o_orderpriority", "o_orderkey"), "SELECT o_orderpriority, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) <= 3")
add("limit_offset", lambda t: t.orders.orderBy("o_orderkey").offset(20).limit(10).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 20")


def node_first(t: Tables) -> DataFrame:
    """Rows of a key arrive with the node record first: a secondary sort inside partitions."""
    g = GRAPHS["rare"](t.spark, t.sf_dir)
    rows = g.nodes.select("id", F.lit(0).alias("tag")).union(g.edges.select(F.col("id1").alias("id"), F.lit(1).alias("tag")))
    return rows.repartition(F.col("id")).sortWithinPartitions("id", "tag")


add("secondary_sort", node_first)
add("distributed_sort", lambda t: t.orders.select("o_orderkey").repartitionByRange(4, "o_orderkey").sortWithinPartitions("o_orderkey"), "SELECT o_orderkey FROM orders")
add("sliding_aggregate", lambda t: t.orders.select("o_orderkey", F.count("*").over(W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-4, 0)).alias("n")), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS n FROM orders")

# set operations
SET_A = "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity >= 40"
SET_B = "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_returnflag = 'R'"


def sets(t: Tables) -> tuple[DataFrame, DataFrame]:
    rows = t.lineitem.select("l_orderkey", "l_partkey", "l_quantity", "l_returnflag")
    return rows.where("l_quantity >= 40").select("l_orderkey", "l_partkey"), rows.where("l_returnflag = 'R'").select("l_orderkey", "l_partkey")


for name, method, word in (("union", "union", "UNION ALL"), ("intersect", "intersect", "INTERSECT"), ("intersect_all", "intersectAll", "INTERSECT ALL"), ("except", "subtract", "EXCEPT"), ("except_all", "exceptAll", "EXCEPT ALL")):
    add(f"set_{name}", lambda t, m=method: (lambda a, b: getattr(a, m)(b))(*sets(t)), f"{SET_A} {word} {SET_B}")
add("set_union_distinct", lambda t: (lambda a, b: a.unionByName(b).distinct())(*sets(t)), f"{SET_A} UNION {SET_B}")

# functions
add(
    "fn_string",
    lambda t: t.part.select("p_partkey", F.upper("p_name").alias("up"), F.char_length("p_type").cast("long").alias("size"), F.concat_ws("-", "p_brand", F.substring("p_type", 1, 3)).alias("tag"), F.translate("p_name", "aeiou", "12345").alias("coded"), F.contains("p_name", F.lit("an")).alias("has")),
    "SELECT p_partkey, upper(p_name) AS up, length(p_type) AS size, concat_ws('-', p_brand, substr(p_type, 1, 3)) AS tag, translate(p_name, 'aeiou', '12345') AS coded, contains(p_name, 'an') AS has FROM part",
)
add("fn_regex_href", lambda t: t.pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")), "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages")
add("fn_url_host", lambda t: t.pages.groupBy(F.parse_url("url", F.lit("HOST")).alias("host")).agg(F.count("*").alias("pages")), "SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, count(*) AS pages FROM pages GROUP BY 1")
add("fn_tokens", lambda t: t.part.select(F.explode(F.split(F.lower("p_name"), " ")).alias("token")).groupBy("token").agg(F.count("*").alias("n")), "SELECT token, count(*) AS n FROM (SELECT unnest(string_split(lower(p_name), ' ')) AS token FROM part) GROUP BY 1")
add("fn_date", lambda t: t.orders.groupBy(F.date_trunc("month", "o_orderdate").cast("date").alias("month")).agg(F.count("*").alias("n"), F.max(F.dayofweek("o_orderdate").cast("long")).alias("last_day")), "SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, count(*) AS n, max(dayofweek(o_orderdate) + 1) AS last_day FROM orders GROUP BY 1")
add("fn_interval", lambda t: t.orders.select("o_orderkey", F.datediff(F.to_date(F.expr("o_orderdate + make_interval(0, 1)")), F.to_date("o_orderdate")).cast("long").alias("days")), "SELECT o_orderkey, date_diff('day', CAST(o_orderdate AS DATE), CAST(o_orderdate + INTERVAL 1 MONTH AS DATE)) AS days FROM orders")
add("fn_math", lambda t: t.part.select("p_partkey", F.round(F.pow("p_size", F.lit(1.5)), 6).alias("power"), F.round(F.log("p_retailprice"), 6).alias("ln"), F.pmod("p_partkey", F.lit(7)).cast("long").alias("rest"), F.shiftright("p_partkey", 2).alias("quarter")), "SELECT p_partkey, round(pow(p_size, 1.5), 6) AS power, round(ln(p_retailprice), 6) AS ln, p_partkey % 7 AS rest, p_partkey >> 2 AS quarter FROM part")
add("fn_decimal_sum", lambda t: t.lineitem.groupBy("l_suppkey").agg(F.sum(F.expr(D2)).cast("decimal(28,2)").alias("price")), f"SELECT l_suppkey, CAST(sum({D2}) AS DECIMAL(28,2)) AS price FROM lineitem GROUP BY 1")
add("fn_hash_mod", lambda t: t.orders.select("o_orderkey", F.floor(F.pmod(F.col("o_orderkey") * 2654435761, F.lit(1000003)) / 100).cast("long").alias("bucket")), "SELECT o_orderkey, (o_orderkey * 2654435761 % 1000003) // 100 AS bucket FROM orders")


def cosines(t: Tables) -> DataFrame:
    """Each vector against vector 0, which is one row."""
    first = t.embeddings.where("vec_id = 0").select(F.col("embedding").alias("y"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, x: s + x)
    return t.embeddings.crossJoin(F.broadcast(first)).select("vec_id", F.round(dot("embedding", "y") / F.sqrt(dot("embedding", "embedding") * dot("y", "y")), 5).alias("cosine"))


add("fn_array_cosine", cosines, "SELECT v.vec_id, round(list_cosine_similarity(CAST(v.embedding AS DOUBLE[]), CAST(f.embedding AS DOUBLE[])), 5) AS cosine FROM embeddings v, (SELECT embedding FROM embeddings WHERE vec_id = 0) f")
add("fn_array_hof", lambda t: t.embeddings.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.aggregate(F.transform("embedding", lambda x: F.abs(x).cast("double")), F.lit(0.0), lambda a, x: a + x), 4).alias("l1")), "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_sum(list_transform(embedding, lambda x: CAST(abs(x) AS DOUBLE))), 4) AS l1 FROM embeddings")
add("fn_map_answers", lambda t: t.orders.groupBy("o_custkey").agg(F.map_from_entries(F.array_sort(F.collect_set(F.struct("o_orderstatus", F.lit(1))))).alias("m")).select("o_custkey", F.coalesce(F.element_at("m", F.lit("F")), F.lit(0)).alias("has_f"), F.size("m").cast("long").alias("kinds")), "SELECT o_custkey, CAST(bool_or(o_orderstatus = 'F') AS INTEGER) AS has_f, count(DISTINCT o_orderstatus) AS kinds FROM orders GROUP BY 1")
add("fn_explode_pairs", lambda t: t.nation.select("n_nationkey", F.posexplode(F.split("n_name", "")).alias("at", "c")).where("c <> ''").groupBy("c").agg(F.count("*").alias("n"), F.min("at").cast("long").alias("first_at")), "SELECT c, count(*) AS n, min(i) AS first_at FROM (SELECT substr(n_name, CAST(i AS INTEGER) + 1, 1) AS c, i FROM nation, range(40) r(i) WHERE i < length(n_name)) GROUP BY c")
add("fn_struct_order", lambda t: t.lineitem.groupBy("l_orderkey").agg(F.max(F.struct("l_shipdate", "l_linenumber", "l_partkey")).alias("m")).select("l_orderkey", F.col("m.l_partkey").alias("last_part")), "SELECT l_orderkey, max(struct_pack(a := l_shipdate, b := l_linenumber, c := l_partkey)).c AS last_part FROM lineitem GROUP BY 1")
add("fn_json_k", lambda t: t.events.groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n")), "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
add("fn_json_roundtrip", lambda t: t.events.select("event_id", F.from_json(F.to_json(F.struct(F.from_json("props", "k long").alias("p"))), "p struct<k: long>").alias("x")).select("event_id", F.col("x.p.k").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")


def recursive_bfs(t: Tables) -> DataFrame:
    """The recursive SQL twin of the distance method; it has no counter and writes no round."""
    g = GRAPHS["order"](t.spark, t.sf_dir)
    return t.spark.sql(
        """WITH RECURSIVE x(id, d) AS (SELECT CAST(1 AS BIGINT), 0 UNION ALL SELECT DISTINCT e.id2, x.d + 1 FROM x JOIN {e} e ON e.id1 = x.id WHERE x.d < 3)
           SELECT id, min(d) AS d FROM x GROUP BY id""",
        e=g.edges,
    )


add("recursive_bfs", recursive_bfs, "WITH RECURSIVE e AS (SELECT l_orderkey*2 AS a, l_partkey*2+1 AS b FROM lineitem UNION SELECT l_partkey*2+1, l_orderkey*2 FROM lineitem), x(id, d) AS (SELECT CAST(1 AS BIGINT), 0 UNION SELECT e.b, x.d + 1 FROM x JOIN e ON e.a = x.id WHERE x.d < 3) SELECT id, min(d) AS d FROM x GROUP BY id")
