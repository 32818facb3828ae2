"""Graphs carried by the given tables. Undirected ones store both orientations; node tables are whole entities."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.ids import text_id, typed_id
from ..tables import GraphTables, symmetrize


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _ends(df: DataFrame, a, b, *more) -> DataFrame:
    return df.select(a.alias("id1"), b.alias("id2"), *more).distinct()


def _ids(*parts: DataFrame) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def _entity(spark, sf_dir, name, key, kind=0, kinds=2) -> DataFrame:
    return table(spark, sf_dir, name).select(typed_id(F.col(key), kind, kinds).alias("id"))


def trade(spark, sf_dir) -> GraphTables:
    """part - supplier: skewed degrees, short paths."""
    e = _ends(table(spark, sf_dir, "lineitem"), typed_id(F.col("l_partkey"), 0, 2), typed_id(F.col("l_suppkey"), 1, 2))
    return GraphTables(_ids(_entity(spark, sf_dir, "part", "p_partkey"), _entity(spark, sf_dir, "supplier", "s_suppkey", 1)), symmetrize(e))


def order(spark, sf_dir) -> GraphTables:
    """order - part: one large component."""
    e = _ends(table(spark, sf_dir, "lineitem"), typed_id(F.col("l_orderkey"), 0, 2), typed_id(F.col("l_partkey"), 1, 2))
    return GraphTables(_ids(_entity(spark, sf_dir, "orders", "o_orderkey"), _entity(spark, sf_dir, "part", "p_partkey", 1)), symmetrize(e))


def rare(spark, sf_dir) -> GraphTables:
    """order - part of large returned items: sparse fragments and many isolated nodes."""
    items = table(spark, sf_dir, "lineitem").where("l_quantity >= 48 and l_returnflag = 'R'")
    e = _ends(items, typed_id(F.col("l_orderkey"), 0, 2), typed_id(F.col("l_partkey"), 1, 2))
    return GraphTables(_ids(_entity(spark, sf_dir, "orders", "o_orderkey"), _entity(spark, sf_dir, "part", "p_partkey", 1)), symmetrize(e))


def custord(spark, sf_dir) -> GraphTables:
    """customer - order: stars."""
    e = _ends(table(spark, sf_dir, "orders"), typed_id(F.col("o_custkey"), 0, 2), typed_id(F.col("o_orderkey"), 1, 2))
    return GraphTables(_ids(_entity(spark, sf_dir, "customer", "c_custkey"), _entity(spark, sf_dir, "orders", "o_orderkey", 1)), symmetrize(e))


def chain(spark, sf_dir, gap_seconds: int | None = None) -> GraphTables:
    """event - next event of its user, with the gap as weight: uniform degrees, long paths; a largest gap cuts them."""
    events = table(spark, sf_dir, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    w = W.partitionBy("user_id").orderBy("at", "event_id")
    linked = events.select("event_id", F.lead("event_id").over(w).alias("next"), (F.lead("at").over(w) - F.col("at")).alias("gap")).where("next is not null")
    if gap_seconds is not None:
        linked = linked.where(F.col("gap") <= gap_seconds * 1_000_000)
    e = linked.select(F.col("event_id").alias("id1"), F.col("next").alias("id2"), (F.col("gap") / 1e6).alias("w"))
    return GraphTables(events.select(F.col("event_id").alias("id")), symmetrize(e))


def session(spark, sf_dir) -> GraphTables:
    return chain(spark, sf_dir, 6 * 3600)


def next_part(spark, sf_dir) -> GraphTables:
    """part -> next different part that the same customer buys (directed)."""
    items = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    e = items.select(F.col("l_partkey").alias("id1"), F.lead("l_partkey").over(w).alias("id2")).where("id2 is not null and id1 <> id2").distinct()
    return GraphTables(table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id")), e, directed=True)


def link(spark, sf_dir) -> GraphTables:
    """page -> what its links name (directed), with targets that have no out-links."""
    pages = table(spark, sf_dir, "pages")
    named = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    e = _ends(named, typed_id(F.col("page_id"), 0, 2), typed_id(text_id(F.col("href")), 1, 2))
    return GraphTables(_ids(pages.select(typed_id(F.col("page_id"), 0, 2).alias("id")), e.select(F.col("id2").alias("id")).distinct()), e, directed=True)


def docline(spark, sf_dir) -> GraphTables:
    """document - line of 20 characters or more: clusters of near copies, with hubs."""
    docs = table(spark, sf_dir, "documents")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.char_length("line") >= 20)
    e = _ends(lines, typed_id(F.col("doc_id"), 0, 2), typed_id(text_id(F.col("line")), 1, 2))
    return GraphTables(_ids(docs.select(typed_id(F.col("doc_id"), 0, 2).alias("id")), e.select(F.col("id2").alias("id")).distinct()), symmetrize(e))


def docdup(spark, sf_dir) -> GraphTables:
    """document - first document with the same text: a star for each text, never all its pairs."""
    docs = table(spark, sf_dir, "documents").select("doc_id", F.sha2(F.col("text").cast("binary"), 256).alias("h"))
    first = docs.groupBy("h").agg(F.min("doc_id").alias("first"))
    e = docs.join(first, "h").where("doc_id <> first").select(F.col("first").alias("id1"), F.col("doc_id").alias("id2"))
    return GraphTables(docs.select(F.col("doc_id").alias("id")), symmetrize(e))


def coorder(spark, sf_dir) -> GraphTables:
    """part - part in one order, weighted by the number of shared orders: dense."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    pairs = items.join(items.withColumnRenamed("l_partkey", "other"), "l_orderkey").where("l_partkey < other")
    e = pairs.groupBy(F.col("l_partkey").alias("id1"), F.col("other").alias("id2")).agg(F.count("*").cast("double").alias("w"))
    return GraphTables(table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id")), symmetrize(e))


def supp(spark, sf_dir) -> GraphTables:
    """supplier - supplier with common parts of quantity 45 or more, weighted by their number."""
    items = table(spark, sf_dir, "lineitem").where("l_quantity >= 45").select("l_partkey", "l_suppkey").distinct()
    pairs = items.join(items.withColumnRenamed("l_suppkey", "other"), "l_partkey").where("l_suppkey < other")
    e = pairs.groupBy(F.col("l_suppkey").alias("id1"), F.col("other").alias("id2")).agg(F.count("*").cast("double").alias("w"))
    return GraphTables(table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("id")), symmetrize(e))


def nation(spark, sf_dir) -> GraphTables:
    """nation - nation by what customers of one buy from suppliers of the other."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", F.col("l_extendedprice").cast("decimal(18,2)").alias("price"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("c_custkey"))
    customers = table(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("x"))
    suppliers = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("y"))
    flows = items.join(orders, "l_orderkey").join(customers, "c_custkey").join(suppliers, "l_suppkey").where("x <> y")
    e = flows.groupBy(F.least("x", "y").alias("id1"), F.greatest("x", "y").alias("id2")).agg(F.sum("price").cast("double").alias("w"))
    return GraphTables(table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("id")), symmetrize(e))


def emb(spark, sf_dir) -> GraphTables:
    """vector - vector of the same label, weighted by 1 - cosine."""
    v = table(spark, sf_dir, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    other = v.select(F.col("vec_id").alias("o"), "label", F.col("x").alias("y"))

    def dot(a, b):
        return F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda s, z: s + z)

    pairs = v.join(other, "label").where("vec_id < o")
    w = F.round(1 - dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y")), 6)
    return GraphTables(v.select(F.col("vec_id").alias("id")), symmetrize(pairs.select(F.col("vec_id").alias("id1"), F.col("o").alias("id2"), w.alias("w"))))


def conv(spark, sf_dir) -> GraphTables:
    """turn - next turn of its conversation: tiny paths."""
    turns = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 100 + F.col("turn")).alias("id"), "conv_id", "turn")
    w = W.partitionBy("conv_id").orderBy("turn")
    e = turns.select(F.col("id").alias("id1"), F.lead("id").over(w).alias("id2")).where("id2 is not null")
    return GraphTables(turns.select("id"), symmetrize(e))


def userkey(spark, sf_dir) -> GraphTables:
    """user - key k in its events' JSON, weighted by their number."""
    events = table(spark, sf_dir, "events").select(typed_id(F.col("user_id"), 0, 2).alias("id1"), typed_id(F.get_json_object("props", "$.k"), 1, 2).alias("id2")).where("id2 is not null")
    e = events.groupBy("id1", "id2").agg(F.count("*").cast("double").alias("w"))
    return GraphTables(_ids(e.select(F.col("id1").alias("id")).distinct(), e.select(F.col("id2").alias("id")).distinct()), symmetrize(e))


def kw(spark, sf_dir) -> GraphTables:
    """part - order - customer with text, suppliers isolated: the keyword graph."""
    t = lambda name: table(spark, sf_dir, name)
    nodes = _ids(
        t("part").select(typed_id(F.col("p_partkey"), 0, 4).alias("id"), F.concat_ws(" ", "p_name", "p_type").alias("t")),
        t("orders").select(typed_id(F.col("o_orderkey"), 1, 4), "o_orderpriority"),
        t("supplier").select(typed_id(F.col("s_suppkey"), 2, 4), "s_name"),
        t("customer").select(typed_id(F.col("c_custkey"), 3, 4), "c_mktsegment"),
    )
    e = _ends(t("lineitem"), typed_id(F.col("l_partkey"), 0, 4), typed_id(F.col("l_orderkey"), 1, 4)).union(
        _ends(t("orders"), typed_id(F.col("o_orderkey"), 1, 4), typed_id(F.col("o_custkey"), 3, 4))
    )
    return GraphTables(nodes, symmetrize(e))


GRAPHS = {
    "trade": trade, "order": order, "rare": rare, "custord": custord, "chain": chain, "session": session, "next": next_part, "link": link,
    "docline": docline, "docdup": docdup, "coorder": coorder, "supp": supp, "nation": nation, "emb": emb, "conv": conv, "userkey": userkey, "kw": kw,
}
