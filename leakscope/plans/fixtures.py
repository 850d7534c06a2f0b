"""Attribute graphs and friendship read out of the given tables, and the SQL that says the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from leakscope.operators.graphs import build_edges
from leakscope.sources.tables import materialise, read_table

SENSITIVE = "brand:Brand#7"
#: Thresholds from quantiles of the thin purchase graphs.
THETA_LR, THETA_CR, THETA_HR = 0.36, 0.41, 0.0257


def users(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "customer", "c_custkey").select(F.col("c_custkey").alias("user_id"))


def purchases(spark: SparkSession, sf_dir: str, thin: bool = True, graph: str = "brand") -> DataFrame:
    """Customers and parts, one graph for each brand (or brand and type, size, supplier)."""
    orders = read_table(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    lines = read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_returnflag")
    if thin:
        lines = lines.where("l_returnflag = 'R'")
    parts = read_table(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type", "p_size")
    rows = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(parts, F.col("l_partkey") == F.col("p_partkey"))
    names = {
        "brand": F.concat(F.lit("brand:"), "p_brand"), "bt": F.concat(F.lit("bt:"), "p_brand", F.lit(":"), "p_type"),
        "size": F.concat(F.lit("size:"), F.col("p_size").cast("string")), "supp": F.lit("supp"),
    }
    return build_edges(rows, F.col("o_custkey"), F.col("l_suppkey" if graph == "supp" else "p_partkey"), names[graph])


def friend_groups(spark: SparkSession, sf_dir: str, unit: str = "day") -> DataFrame:
    """(node, cell): customers and the nation and day (or week) of their orders, for cells with two customers
    at least.  Two customers are friends if they share a cell, so links need not be written as pairs."""
    c = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    o = read_table(spark, sf_dir, "orders", "o_custkey", "o_orderdate")
    cell = F.struct("c_nationkey", F.date_trunc(unit, F.col("o_orderdate").cast("timestamp")).alias("t"))
    rows = o.join(c, F.col("o_custkey") == F.col("c_custkey")).dropna(subset=["c_nationkey", "o_orderdate"]).select(F.col("c_custkey").alias("node"), cell.alias("cell")).distinct()
    return rows.join(rows.groupBy("cell").agg(F.count("*").alias("_n")).where("_n > 1").select("cell"), "cell", "left_semi").select("node", "cell")


def friend_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(node, region, cell): the same as the nation, in which all friends of a customer live, and the day."""
    return friend_groups(spark, sf_dir).select("node", F.col("cell.c_nationkey").alias("region"), F.unix_micros("cell.t").alias("cell"))


def friends(spark: SparkSession, sf_dir: str, unit: str = "day") -> DataFrame:
    """Customers of one nation with an order in the same day or week."""
    c = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    o = read_table(spark, sf_dir, "orders", "o_custkey", "o_orderdate")
    rows = o.join(c, F.col("o_custkey") == F.col("c_custkey")).select("c_custkey", "c_nationkey", F.date_trunc(unit, F.col("o_orderdate").cast("timestamp")).alias("t")).distinct()
    a, b = rows.withColumnRenamed("c_custkey", "u"), rows.withColumnRenamed("c_custkey", "v")
    return a.join(b, ["c_nationkey", "t"]).where("u < v").select("u", "v").distinct()


def single_valued(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Market segment and nation as graphs with one value a user; 30% of users hide their segment."""
    from leakscope.functions.portable import MODULUS, portable_hash

    c = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    seg = c.where(portable_hash(F.col("c_custkey"), 9) >= int(0.3 * MODULUS)).select(
        F.lit("segment").alias("graph_id"), F.col("c_custkey").alias("user_id"), F.ascii("c_mktsegment").cast("long").alias("value_id")
    )
    return seg.unionByName(c.select(F.lit("nation").alias("graph_id"), F.col("c_custkey").alias("user_id"), F.col("c_nationkey").cast("long").alias("value_id")))


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents and their distinct lower-case words, one graph for each initial.

    The words of a row are made distinct within it; only those of an id that several rows bear go through an exchange.
    """
    d = read_table(spark, sf_dir, "documents", "doc_id", "text").where(F.col("doc_id").isNotNull() & F.col("text").isNotNull())
    twice = materialise(read_table(spark, sf_dir, "documents", "doc_id").groupBy("doc_id").count().where("count > 1").select("doc_id"), "twice")
    edges = lambda rows: rows.select(
        F.col("doc_id").alias("user_id"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0)))).alias("value_id")
    ).select(F.concat(F.lit("w:"), F.substring("value_id", 1, 1)).alias("graph_id"), "user_id", "value_id")
    if twice.isEmpty():
        return edges(d)
    return edges(d.join(twice, "doc_id", "left_anti")).unionByName(edges(d.join(twice, "doc_id", "left_semi")).distinct())


def language_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A binary attribute: whether a document is English."""
    d = read_table(spark, sf_dir, "documents", "doc_id", "lang")
    return d.select(F.lit("lang").alias("graph_id"), F.col("doc_id").alias("user_id"), F.when(F.col("lang") == "en", "en").otherwise("other").alias("value_id"))


EDGE_SQL = """edge AS (SELECT DISTINCT 'brand:' || p_brand AS graph_id, o_custkey AS user_id, p_partkey AS value_id
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE l_returnflag = 'R')"""
FRIEND_SQL = """day_orders AS (SELECT DISTINCT c_custkey, c_nationkey, CAST(o_orderdate AS DATE) AS t FROM orders JOIN customer ON o_custkey = c_custkey),
friend AS (SELECT DISTINCT a.c_custkey AS u, b.c_custkey AS v FROM day_orders a JOIN day_orders b
  ON a.c_nationkey = b.c_nationkey AND a.t = b.t AND a.c_custkey < b.c_custkey)"""
SINGLE_SQL = """single AS (SELECT 'segment' AS graph_id, c_custkey AS user_id, CAST(ascii(c_mktsegment) AS BIGINT) AS value_id FROM customer
    WHERE (((c_custkey % 2147483647) * 48271 + 9) % 2147483647 * 69621 + 1) % 2147483647 >= 644245094
  UNION ALL SELECT 'nation', c_custkey, CAST(c_nationkey AS BIGINT) FROM customer)"""
WORDS_SQL = """words AS (SELECT DISTINCT 'w:' || substr(w, 1, 1) AS graph_id, doc_id AS user_id, w AS value_id
  FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents))"""
