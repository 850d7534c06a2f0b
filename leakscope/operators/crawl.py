"""Bounded sampling of a network around a target by random walks that avoid finished regions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from leakscope.functions.portable import portable_hash, unit
from leakscope.sources.tables import materialise


@dataclass(frozen=True)
class CrawlPolicy:
    """Nearer nodes and preferred types first: weight = type weight * decay ** distance."""

    type_weight: dict[str, float] = field(default_factory=lambda: {"u": 1.0, "p": 0.5})
    decay: float = 0.5


def network(friend: DataFrame | None, like: DataFrame | None) -> DataFrame:
    """(a, b) in both directions over nodes named by type: u:<user>, p:<value>."""
    out = None
    if friend is not None:
        f = friend.select(F.concat(F.lit("u:"), "u").alias("a"), F.concat(F.lit("u:"), "v").alias("b"))
        out = f.union(f.select("b", "a"))
    if like is not None:
        x = like.select(F.concat(F.lit("u:"), "user_id").alias("a"), F.concat(F.lit("p:"), "value_id").alias("b")).distinct()
        x = x.union(x.select("b", "a"))
        out = x if out is None else out.union(x)
    if out is None:
        raise ValueError("no links")
    return out.distinct()


def distances(known: DataFrame, target: str, most: int) -> DataFrame:
    """(node, dist) up to `most` steps over known links (a, b)."""
    seen = known.sparkSession.createDataFrame([(target, 0)], "node string, dist int")
    for k in range(1, most + 1):
        ring = seen.where(F.col("dist") == k - 1).join(known, F.col("node") == F.col("a")).select(F.col("b").alias("node")).distinct()
        seen = seen.unionByName(ring.join(seen, "node", "left_anti").withColumn("dist", F.lit(k)))
    return seen


def sinks(done: DataFrame, known: DataFrame, radius: int) -> DataFrame:
    """Crawled nodes around which every node known within `radius` steps is crawled too."""
    open_ = known.select(F.col("a").alias("node")).union(known.select(F.col("b").alias("node"))).distinct().join(done, "node", "left_anti")
    near = open_
    for _ in range(radius):
        more = near.join(known, F.col("node") == F.col("a")).select(F.col("b").alias("node"))
        near = near.union(more).distinct()
    return done.select("node").join(near, "node", "left_anti")


def sinks_of_groups(done: DataFrame, members: DataFrame, radius: int) -> DataFrame:
    """The same where all nodes of a cell of (node, cell) are linked, by way of the cells instead of pairs."""
    near = members.select("node").distinct().join(done, "node", "left_anti")
    for _ in range(radius):
        cells = members.join(near, "node", "left_semi").select("cell").distinct()
        near = near.union(members.join(cells, "cell", "left_semi").select("node")).distinct()
    return done.select("node").join(near, "node", "left_anti")


def weights(candidates: DataFrame, policy: CrawlPolicy, by: str | None = None) -> DataFrame:
    """Adds p: the chance of each candidate (node, dist), normalised over all or over each `by`."""
    kind = F.substring("node", 1, 1)
    w = F.lit(0.0)
    for k, x in policy.type_weight.items():
        w = F.when(kind == k, F.lit(x)).otherwise(w)
    rows = candidates.withColumn("w", w * F.pow(F.lit(policy.decay), F.col("dist").cast("double")))
    over = Window.partitionBy(*([by] if by else []))
    return rows.withColumn("p", F.col("w") / F.sum("w").over(over)).drop("w")


def links_of_groups(members: DataFrame) -> Callable[[DataFrame], DataFrame]:
    """The links (a, b) of given nodes (a) where all nodes of a cell of (node, cell) are linked; for `crawl`."""

    def of(nodes: DataFrame) -> DataFrame:
        mine = members.join(nodes.select(F.col("a").alias("node")), "node", "left_semi").select(F.col("node").alias("a"), "cell")
        return mine.join(members.select(F.col("node").alias("b"), "cell"), "cell").where("a <> b").select("a", "b").distinct()

    return of


def links_of_likes(like: DataFrame) -> Callable[[DataFrame], DataFrame]:
    """The links (a, b) of given nodes (a) in network(None, like), with every like written once instead of in both directions."""
    pairs = materialise(like.select("user_id", "value_id").distinct(), "likes")
    x = pairs.select(F.concat(F.lit("u:"), "user_id").alias("a"), F.concat(F.lit("p:"), "value_id").alias("b"))
    both = (x, x.select(F.col("b").alias("a"), F.col("a").alias("b")))
    return lambda nodes: both[0].join(nodes.select("a"), "a", "left_semi").union(both[1].join(nodes.select("a"), "a", "left_semi"))


def most_linked(members: DataFrame) -> str | None:
    """The node with the most links, of equal ones the first by name, or None.

    The sizes of a node's cells bound its links from above; links are counted only for nodes whose bound
    reaches the count of the node with the highest bound.
    """
    of = links_of_groups(members)
    size = members.groupBy("cell").agg((F.count("*") - 1).alias("_n"))
    bound = materialise(members.join(size, "cell").groupBy(F.col("node").alias("a")).agg(F.sum("_n").alias("most")), "bound")
    top = bound.orderBy(F.desc("most"), "a").limit(1)
    least = of(top.select("a")).count()
    first = of(bound.where(F.col("most") >= least).select("a")).groupBy("a").count().orderBy(F.desc("count"), "a").first()
    return first["a"] if first else None


def crawl(links: DataFrame | Callable[[DataFrame], DataFrame], target: str, d: int, n_c: int, policy: CrawlPolicy | None = None, seed: int = 1, batch: int = 1) -> DataFrame:
    """(node, dist, crawl_order) of at most n_c nodes within d steps of the target.

    `links` is (a, b), or gives the links (a, b) of the nodes (a) that it is asked for.

    Each round walks `batch` tokens from one state, d draws each, and crawls where they end; crawling a
    node reveals its links.  Before draw i the crawled nodes whose ball of radius d - i is finished are
    excluded for the rest of the walk, so a walk never ends on a crawled node.  It stops early when no
    token finds a way on.
    """
    policy = policy or CrawlPolicy()
    spark = SparkSession.active()
    of = links if callable(links) else lambda nodes: links.join(nodes, "a", "left_semi")
    done = spark.createDataFrame([(target, 0)], "node string, crawl_order int")
    n = 1
    round_ = 0
    while n < n_c:
        known = materialise(of(done.select(F.col("node").alias("a"))), "known")
        both = materialise(known.union(known.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "both")
        dist = materialise(distances(both, target, d), "dist")
        token = spark.range(batch).select(F.col("id").alias("t"), F.lit(target).alias("at"))
        gone = None
        for i in range(1, d + 1):
            more = sinks(done.select("node"), both, d - i)
            gone = materialise(more if gone is None else gone.union(more).distinct(), "gone")
            step = token.join(both, F.col("at") == F.col("a")).select("t", F.col("b").alias("node")).union(token.select("t", F.col("at").alias("node"))).distinct()
            options = weights(step.join(gone, "node", "left_anti").join(dist, "node"), policy, "t")
            order = Window.partitionBy("t").orderBy("node")
            cum = options.withColumn("c", F.sum("p").over(order.rowsBetween(Window.unboundedPreceding, 0)))
            r = unit(portable_hash(F.col("t") * 1009 + round_ * 101 + i, seed))
            token = materialise(cum.where(F.col("c") >= r * 0.999999).groupBy("t").agg(F.min_by("node", "c").alias("at")), "token")
        ends = token.select(F.col("at").alias("node"), "t").join(done, "node", "left_anti").groupBy("node").agg(F.min("t").alias("t"))
        new = [r["node"] for r in ends.orderBy("t").limit(n_c - n).collect()]
        if not new:
            break
        done = done.unionByName(spark.createDataFrame([(x, n + k) for k, x in enumerate(new)], "node string, crawl_order int"))
        n += len(new)
        round_ += 1
        if round_ % 5 == 0:
            done = materialise(done, "done")
    known = materialise(of(done.select(F.col("node").alias("a"))), "known")
    both = materialise(known.union(known.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "both")
    return done.join(distances(both, target, d), "node").select("node", "dist", "crawl_order")
