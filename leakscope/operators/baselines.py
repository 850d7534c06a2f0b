"""Other ways to infer hidden values, to compare with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from leakscope.operators.graphs import symmetric


def popularity_rank(edge_s: DataFrame) -> DataFrame:
    """(value_id, n, rank) by number of likers."""
    n = edge_s.groupBy("value_id").agg(F.count("*").alias("n"))
    return n.withColumn("rank", F.rank().over(Window.orderBy(F.desc("n"))))


def neighbor_vote(friend: DataFrame, edge_s: DataFrame) -> DataFrame:
    """(target, value_id, votes, rank): how many friends publish a value."""
    votes = symmetric(friend).join(edge_s.select(F.col("user_id").alias("v"), "value_id"), "v").groupBy(F.col("u").alias("target"), "value_id").agg(F.count("*").alias("votes"))
    return votes.withColumn("rank", F.rank().over(Window.partitionBy("target").orderBy(F.desc("votes"))))


def cooccurrence(edge: DataFrame, sensitive: str, targets: DataFrame) -> DataFrame:
    """(target, value_id, score): sensitive values by the users with whom a target shares other values."""
    other = edge.where(F.col("graph_id") != sensitive)
    mine = other.join(targets.select(F.col("target").alias("user_id")), "user_id").select(F.col("user_id").alias("target"), "graph_id", "value_id")
    shared = mine.join(other, ["graph_id", "value_id"]).where("user_id <> target").groupBy("target", "user_id").agg(F.count("*").alias("k"))
    s = edge.where(F.col("graph_id") == sensitive).select("user_id", "value_id")
    return shared.join(s, "user_id").groupBy("target", "value_id").agg(F.sum("k").alias("score"))


def naive_bayes(edge: DataFrame, sensitive: str, targets: DataFrame, alpha: float = 1.0) -> DataFrame:
    """(target, cls, score): log of the class's prior and of its published values, with Laplace counts."""
    cls = edge.where(F.col("graph_id") == sensitive).select("user_id", F.col("value_id").alias("cls"))
    other = edge.where(F.col("graph_id") != sensitive).select("user_id", F.concat_ws("=", "graph_id", F.col("value_id").cast("string")).alias("f"))
    priors = cls.groupBy("cls").agg(F.count("*").alias("n"))
    seen = other.join(cls, "user_id").groupBy("f", "cls").agg(F.count("*").alias("k"))
    total = seen.groupBy("cls").agg(F.sum("k").alias("t"))
    size = seen.select("f").distinct().agg(F.count("*").alias("v"))
    base = priors.join(total, "cls", "left").join(F.broadcast(size))  # one row
    base = base.select("cls", F.ln(F.col("n") / F.sum("n").over(Window.partitionBy())).alias("lp"), F.ln(F.coalesce("t", F.lit(0)) + alpha * F.col("v")).alias("ln_t"))
    mine = targets.select(F.col("target").alias("user_id")).join(other, "user_id", "left").join(seen.select("f").distinct(), "f", "left_semi")
    all_ = targets.select("target").distinct().join(F.broadcast(base))  # one row for each class
    counts = mine.groupBy(F.col("user_id").alias("target")).agg(F.count("*").alias("m"))
    extra = mine.join(seen, "f").groupBy(F.col("user_id").alias("target"), "cls").agg(F.sum(F.ln((F.col("k") + alpha) / alpha)).alias("x"))
    rows = all_.join(counts, "target", "left").join(extra, ["target", "cls"], "left")
    m = F.coalesce("m", F.lit(0))
    import math

    return rows.select("target", "cls", (F.col("lp") + F.coalesce("x", F.lit(0.0)) + m * (math.log(alpha) - F.col("ln_t"))).alias("score"))


def decision_tree(edge: DataFrame, sensitive: str, targets: DataFrame, features: int = 256, depth: int = 6) -> DataFrame:
    """(target, cls, score) by Spark's decision tree over hashed published attributes."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import HashingTF, StringIndexer
    from pyspark.ml.functions import vector_to_array

    bags = edge.where(F.col("graph_id") != sensitive).groupBy("user_id").agg(F.collect_set("graph_id").alias("bag"))
    cls = edge.where(F.col("graph_id") == sensitive).select("user_id", F.col("value_id").cast("string").alias("cls"))
    train = HashingTF(numFeatures=features, inputCol="bag", outputCol="features").transform(bags.join(cls, "user_id"))
    labels = StringIndexer(inputCol="cls", outputCol="label").fit(train)
    model = DecisionTreeClassifier(maxDepth=depth, seed=1).fit(labels.transform(train))
    rows = HashingTF(numFeatures=features, inputCol="bag", outputCol="features").transform(bags.join(targets.select(F.col("target").alias("user_id")), "user_id"))
    p = model.transform(rows).select(F.col("user_id").alias("target"), F.posexplode(vector_to_array("probability")).alias("i", "score"))
    return p.select("target", F.element_at(F.array(*map(F.lit, labels.labels)), F.col("i") + 1).alias("cls"), "score")


def name_similarity(graphs: DataFrame) -> DataFrame:
    """(a, b, j): Jaccard of the words in two graphs' names; the semantic measure that structure replaces."""
    g = graphs.select("graph_id", F.array_distinct(F.regexp_extract_all(F.lower("graph_id"), F.lit("[a-z]+|[0-9]+"), F.lit(0))).alias("x"))
    tokens = g.select("graph_id", F.explode("x").alias("w"))
    met = tokens.toDF("a", "w").join(tokens.toDF("b", "w"), "w").where("a < b").select("a", "b").distinct()
    ga, gb = g.toDF("a", "xa"), g.toDF("b", "xb")
    return met.join(ga, "a").join(gb, "b").select("a", "b", (F.size(F.array_intersect("xa", "xb")) / F.size(F.array_union("xa", "xb"))).alias("j"))


def tune_quota(score: Callable[[dict[str, float]], float], graphs: list[str], budget: int = 12, seed: int = 0) -> tuple[dict[str, float], float]:
    """Random search over quotas by a measured accuracy, halving the spread around the best: a plain
    stand-in for weights found by repeated evaluation."""
    import random

    r = random.Random(seed)
    best, top = {g: 1.0 for g in graphs}, score({g: 1.0 for g in graphs})
    spread = 1.0
    for i in range(budget - 1):
        trial = {g: best[g] * 2 ** r.uniform(-spread, spread) for g in graphs}
        got = score(trial)
        if got > top:
            best, top = trial, got
        if i % 4 == 3:
            spread /= 2
    return best, top
