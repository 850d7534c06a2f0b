"""Fresh integer ids, contiguous within a node type, in an order given by a salted hash."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from leakscope.functions.portable import portable_hash


def anonymize(nodes: DataFrame, salt: int = 17, buckets_bits: int = 10) -> DataFrame:
    """(node_type, native_id, anon_id) from distinct (node_type, native_id).

    Ids are numbered without one task for all rows: rows are counted by type and hash bucket, the few
    counts are summed up, and rows are numbered inside their bucket.
    """
    rows = nodes.select("node_type", "native_id").distinct().withColumn("_h", portable_hash(F.col("native_id"), salt))
    rows = rows.withColumn("_b", F.shiftright("_h", 31 - buckets_bits))
    before = Window.orderBy("node_type", "_b").rowsBetween(Window.unboundedPreceding, -1)
    firsts = rows.groupBy("node_type", "_b").agg(F.count("*").alias("_n")).select("node_type", "_b", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_first"))
    inside = Window.partitionBy("node_type", "_b").orderBy("_h", "native_id")
    return rows.withColumn("_r", F.row_number().over(inside)).join(firsts, ["node_type", "_b"]).select("node_type", "native_id", (F.col("_first") + F.col("_r") - 1).alias("anon_id"))


def nodes_of(edge: DataFrame) -> DataFrame:
    """Node types sort users first, then the values of each graph."""
    users = edge.select(F.lit("0:user").alias("node_type"), F.col("user_id").alias("native_id"))
    return users.union(edge.select(F.concat(F.lit("1:"), "graph_id"), "value_id")).distinct()


def apply_map(edge: DataFrame, node_map: DataFrame, scope: str = "all") -> DataFrame:
    """The edge table under new ids; with scope `users`, values keep theirs."""
    users = node_map.where("node_type = '0:user'").select(F.col("native_id").alias("user_id"), F.col("anon_id").alias("_u"))
    out = edge.join(users, "user_id")
    if scope == "all":
        values = node_map.where("node_type <> '0:user'").select(F.substring("node_type", 3, 1000).alias("graph_id"), F.col("native_id").alias("value_id"), F.col("anon_id").alias("_v"))
        out = out.join(values, ["graph_id", "value_id"]).drop("value_id").withColumnRenamed("_v", "value_id")
    return out.select("graph_id", F.col("_u").alias("user_id"), "value_id")
