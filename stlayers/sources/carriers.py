"""The given tables as space-time datasets: each carrier has x, y and t, and its own columns besides."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ev(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of users: value by the number in props, at ts."""
    k = F.get_json_object("props", "$.k").cast("double")
    return read(spark, sf_dir, "events").select(
        F.col("event_id").alias("id"), F.col("user_id").alias("oid"), "event_type", F.col("value").alias("x"), k.alias("y"), F.col("ts").alias("t"))


def li(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "lineitem").select(
        "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", (F.col("l_extendedprice") / 1000).alias("x"), F.col("l_quantity").alias("y"),
        F.col("l_shipdate").alias("t"), "l_returnflag")


def li_drift(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As li, but the busy area moves every year."""
    year = F.year("l_shipdate") - 1995
    return read(spark, sf_dir, "lineitem").select(
        "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", (F.col("l_extendedprice") / 4000 + 10 * year).alias("x"),
        (F.col("l_quantity") * F.col("l_quantity") / 50).alias("y"), F.col("l_shipdate").alias("t"))


def od(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders, customer = read(spark, sf_dir, "orders"), read(spark, sf_dir, "customer")
    return orders.join(customer, orders["o_custkey"] == customer["c_custkey"]).select(
        F.col("o_orderkey").alias("id"), F.col("o_custkey").alias("oid"), (F.col("o_totalprice") / 5000).alias("x"),
        ((F.col("c_acctbal") + 1000) / 110).alias("y"), F.col("o_orderdate").alias("t"))


def geo_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Wide records: each event carries a document."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    n = docs.count()
    events = ev(spark, sf_dir).withColumn("doc_id", F.col("id") % n)
    return events.join(docs, "doc_id")


def boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Extended objects: the space-time box of each user's day."""
    return ev(spark, sf_dir).groupBy("oid", F.to_date("t").alias("day")).agg(
        F.min("x").alias("x1"), F.max("x").alias("x2"), F.min("y").alias("y1"), F.max("y").alias("y2"),
        F.min("t").alias("t1"), F.max("t").alias("t2"), F.count(F.lit(1)).alias("n"))


def places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Named half-open areas: nation k is a square of a 5 by 5 board."""
    nation, region = read(spark, sf_dir, "nation"), read(spark, sf_dir, "region")
    k = F.col("n_nationkey")
    x1, y1 = (k % 5 * 20).cast("double"), (F.floor(k / 5) * 20).cast("double")
    return nation.join(F.broadcast(region), nation["n_regionkey"] == region["r_regionkey"]).select(
        F.col("n_name").alias("place"), F.col("r_name").alias("region"), x1.alias("x1"), y1.alias("y1"), (x1 + 20).alias("x2"), (y1 + 20).alias("y2"))


def emb3(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = F.col("embedding")
    return read(spark, sf_dir, "embeddings").select(
        F.col("vec_id").alias("id"), "label", *[F.get(e, i).cast("double").alias(c) for i, c in enumerate("abc")])


CARRIERS = {"ev": ev, "li": li, "li_drift": li_drift, "od": od, "geo_docs": geo_docs}

EV_SQL = """(SELECT event_id AS id, user_id AS oid, event_type, value AS x, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS y, ts AS t FROM events)"""
LI_SQL = """(SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice / 1000 AS x, l_quantity AS y, l_shipdate AS t, l_returnflag FROM lineitem)"""
LI_DRIFT_SQL = """(SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice / 4000 + 10 * (year(l_shipdate) - 1995) AS x,
 l_quantity * l_quantity / 50 AS y, l_shipdate AS t FROM lineitem)"""
OD_SQL = """(SELECT o_orderkey AS id, o_custkey AS oid, o_totalprice / 5000 AS x, (c_acctbal + 1000) / 110 AS y, o_orderdate AS t
 FROM orders JOIN customer ON o_custkey = c_custkey)"""
BOXES_SQL = f"""(SELECT oid, CAST(t AS DATE) AS day, min(x) AS x1, max(x) AS x2, min(y) AS y1, max(y) AS y2, min(t) AS t1, max(t) AS t2, count(*) AS n
 FROM {EV_SQL} GROUP BY ALL)"""
PLACES_SQL = """(SELECT n_name AS place, r_name AS region, CAST(n_nationkey % 5 * 20 AS DOUBLE) AS x1, CAST(n_nationkey // 5 * 20 AS DOUBLE) AS y1,
 CAST(n_nationkey % 5 * 20 + 20 AS DOUBLE) AS x2, CAST(n_nationkey // 5 * 20 + 20 AS DOUBLE) AS y2 FROM nation JOIN region ON n_regionkey = r_regionkey)"""
