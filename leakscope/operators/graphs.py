"""Attribute graphs as one edge table, friendship as canonical pairs, and operators on them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from leakscope.schema import EDGE, FRIEND, require
from leakscope.sources.tables import materialise


def build_edges(df: DataFrame, user: Column, value: Column, graph: Column) -> DataFrame:
    """Distinct (graph_id, user_id, value_id); rows without a user or a value say nothing."""
    rows = df.select(graph.alias("graph_id"), user.alias("user_id"), value.alias("value_id"))
    return rows.dropna(subset=["graph_id", "user_id", "value_id"]).distinct()


def build_friend(df: DataFrame, u: Column, v: Column) -> DataFrame:
    """Undirected pairs with u < v, without loops and repeats."""
    return df.select(F.least(u, v).alias("u"), F.greatest(u, v).alias("v")).where("u <> v").distinct()


def symmetric(friend: DataFrame) -> DataFrame:
    require(friend, FRIEND)
    return friend.select("u", "v").unionByName(friend.select(F.col("v").alias("u"), F.col("u").alias("v")))


def friend_as_edges(friend: DataFrame, name: str = "friend") -> DataFrame:
    """Friendship as an attribute graph: a user's values are the user's neighbours."""
    return symmetric(friend).select(F.lit(name).alias("graph_id"), F.col("u").alias("user_id"), F.col("v").alias("value_id"))


def graph_stats(edge: DataFrame) -> DataFrame:
    """Users, values, links, density, mean degree and whether no user has two values, for every graph."""
    require(edge, EDGE)
    by_user = edge.groupBy("graph_id", "user_id").agg(F.count("*").alias("d"))
    users = by_user.groupBy("graph_id").agg(F.count("*").alias("n_users"), F.sum("d").alias("n_edges"), F.max("d").alias("most"))
    values = edge.select("graph_id", "value_id").distinct().groupBy("graph_id").agg(F.count("*").alias("n_values"))
    return users.join(values, "graph_id").select(
        "graph_id", "n_users", "n_values", "n_edges", (F.col("n_edges") / (F.col("n_users") * F.col("n_values"))).alias("density"),
        (F.col("n_edges") / F.col("n_users")).alias("mean_degree"), (F.col("most") == 1).alias("single_valued"),
    )


def dataset_stats(edge: DataFrame) -> DataFrame:
    """Attributes, values and profiles of a data set."""
    return edge.agg(
        F.countDistinct("graph_id").alias("n_attributes"), F.countDistinct("graph_id", "value_id").alias("n_values"), F.countDistinct("user_id").alias("n_profiles")
    )


def degrees(edge: DataFrame) -> DataFrame:
    return edge.groupBy("graph_id", "user_id").agg(F.count("*").alias("degree"))


def working_nodes(edge: DataFrame, friend: DataFrame | None = None) -> DataFrame:
    """Users and values of the working graph, as one count."""
    users = edge.select(F.col("user_id").cast("string").alias("n"))
    if friend is not None:
        users = users.union(symmetric(friend).select(F.col("u").cast("string")))
    users = users.select(F.concat(F.lit("u:"), "n").alias("node"))
    values = edge.select(F.concat_ws(":", F.lit("v"), "graph_id", F.col("value_id").cast("string")).alias("node"))
    return users.union(values).distinct().agg(F.count("*").alias("n_nodes"))


def khop(friend: DataFrame, start: DataFrame, hops: int) -> DataFrame:
    """(node, dist): breadth-first distances up to `hops` from the nodes of `start`."""
    both = symmetric(friend)
    seen = start.select("node").distinct().withColumn("dist", F.lit(0))
    for k in range(1, hops + 1):
        edge = seen.where(F.col("dist") == k - 1).join(both, F.col("node") == F.col("u")).select(F.col("v").alias("node")).distinct()
        seen = materialise(seen.unionByName(edge.join(seen, "node", "left_anti").withColumn("dist", F.lit(k))), "khop")
    return seen


def reach_upwards(members: DataFrame) -> DataFrame:
    """(node): the smallest node and all that links from smaller to larger nodes lead to, where nodes of one
    cell of (node, cell) are linked; one null if there are none.

    A cell passes on to all of its nodes above the smallest that was reached, so no pair is formed; rounds
    end when nothing is new.
    """
    seen = new = materialise(members.agg(F.min("node").alias("node")), "reach")
    while True:
        low = members.join(new, "node", "left_semi").groupBy("cell").agg(F.min("node").alias("_low"))
        found = members.join(low, "cell").where(F.col("node") > F.col("_low")).select("node").distinct()
        new = materialise(found.join(seen, "node", "left_anti"), "new")
        if new.isEmpty():
            return seen
        seen = materialise(seen.unionByName(new), "reach")


def connected_components(pairs: DataFrame) -> DataFrame:
    """(node, component) with the component's smallest node, by contracting links to smaller names."""
    left, total = materialise(pairs.select("u", "v").where("u <> v").distinct(), "cc"), None
    if left.isEmpty():
        return left.select(F.col("u").alias("node"), F.col("v").alias("component"))
    while not left.isEmpty():
        step = symmetric(left).groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("node"), F.least("u", "m").alias("component"))
        step = materialise(step, "step")
        a = step.select(F.col("node").alias("u"), F.col("component").alias("cu"))
        b = step.select(F.col("node").alias("v"), F.col("component").alias("cv"))
        left = materialise(
            left.join(a, "u").join(b, "v").where("cu <> cv").select(F.least("cu", "cv").alias("u"), F.greatest("cu", "cv").alias("v")).distinct(), "cc"
        )
        if total is None:
            total = step
        else:
            onto = step.select(F.col("node").alias("component"), F.col("component").alias("to"))
            total = total.join(onto, "component", "left").select("node", F.coalesce("to", "component").alias("component"))
    return materialise(total, "components")


def common_friends(friend: DataFrame) -> DataFrame:
    """(u, v, n): friends that two friends share; a hub's pairs are met only for real friend pairs."""
    both = symmetric(friend)
    a, b = both.select("u", F.col("v").alias("w")), both.select(F.col("u").alias("v"), F.col("v").alias("w"))
    return friend.join(a, "u").join(b, ["v", "w"]).groupBy("u", "v").agg(F.count("*").alias("n"))


def pair_cost(edge: DataFrame) -> DataFrame:
    """Work of pairwise comparison by graph: pairs possible, pairs that share a value (with repeats), largest value."""
    d = edge.groupBy("graph_id", "value_id").agg(F.count("*").alias("d"))
    shared = d.groupBy("graph_id").agg(F.sum(F.expr("d * (d - 1) div 2")).alias("n_shared"), F.max("d").alias("most"))
    users = edge.groupBy("graph_id").agg(F.countDistinct("user_id").alias("n"))
    return shared.join(users, "graph_id").select("graph_id", F.expr("n * (n - 1) div 2").alias("n_pairs"), "n_shared", "most")
