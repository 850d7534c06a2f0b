"""Which graph a walk takes from a user, and the whole transition kernel."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def graph_choice(edge: DataFrame, quota: DataFrame) -> DataFrame:
    """(user_id, graph_id, degree, p): quota shares among the graphs in which the user has a link."""
    deg = edge.groupBy("user_id", "graph_id").agg(F.count("*").alias("degree"))
    rows = deg.join(quota.select("graph_id", "q"), "graph_id")
    return rows.select("user_id", "graph_id", "degree", (F.col("q") / F.sum("q").over(Window.partitionBy("user_id"))).alias("p"))


def kernel(edge: DataFrame, quota: DataFrame, friend: str | None = None) -> DataFrame:
    """(node, graph_id, next, p).  Nodes are words: u:<user>, v:<graph>:<value>.

    In the graph named `friend` a user's values are users.  Rows of a node sum up to 1.
    """
    choice = graph_choice(edge, quota)
    links = edge.join(choice, ["user_id", "graph_id"])
    user = F.concat(F.lit("u:"), F.col("user_id"))
    is_friend = F.col("graph_id") == F.lit(friend) if friend else F.lit(False)
    value = F.when(is_friend, F.concat(F.lit("u:"), F.col("value_id"))).otherwise(F.concat(F.lit("v:"), F.col("graph_id"), F.lit(":"), F.col("value_id")))
    out = links.select(user.alias("node"), "graph_id", value.alias("next"), (F.col("p") / F.col("degree")).alias("p"))
    liked = edge.where(~is_friend).join(quota.select("graph_id"), "graph_id", "left_semi")
    by_value = liked.groupBy("graph_id", "value_id").agg(F.count("*").alias("likers"))
    back = liked.join(by_value, ["graph_id", "value_id"]).select(value.alias("node"), "graph_id", user.alias("next"), (1.0 / F.col("likers")).alias("p"))
    return out.unionByName(back)


def adjacency(trans: DataFrame) -> DataFrame:
    """(node, choices): for each node an array of (graph, share of the graph, sorted neighbours), graphs in order."""
    by_graph = trans.groupBy("node", "graph_id").agg(F.sum("p").alias("share"), F.array_sort(F.collect_set("next")).alias("nexts"))
    return by_graph.groupBy("node").agg(F.array_sort(F.collect_list(F.struct("graph_id", "share", "nexts"))).alias("choices"))
