"""Which learning graphs take part: by thresholds, by rank, at random, by hand, by one measure's bin."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from leakscope.functions.portable import portable_hash
from leakscope.operators.hamming import hamming


SPREAD = 65537


def prefilter(rates: DataFrame, theta_lr: float | None, theta_cr: float | None) -> DataFrame:
    """The graphs that pass the cheap tests; only these are worth comparing pair by pair."""
    ok: Column = F.lit(True)
    if theta_lr is not None:
        ok = ok & (F.col("lr") > theta_lr)
    if theta_cr is not None:
        ok = ok & (F.col("cr") > theta_cr)
    return rates.where(ok)


def select_graphs(rates: DataFrame, distance: DataFrame, theta_lr: float | None = 0.2, theta_cr: float | None = 0.6, theta_hr: float | None = 0.04, hr_rule: str = "below") -> DataFrame:
    """All graphs with lr, cr, hr and `reason`: ok, or the first test that failed."""
    got = rates.join(distance.select("graph_id", "hr"), "graph_id", "left")
    reason: Column = F.lit("ok")
    if theta_hr is not None:
        bad = F.col("hr") >= theta_hr if hr_rule == "below" else F.col("hr") <= theta_hr
        reason = F.when(F.col("hr").isNull(), "undefined").when(bad, "hr").otherwise(reason)
    if theta_cr is not None:
        reason = F.when(F.col("cr") <= theta_cr, "cr").otherwise(reason)
    if theta_lr is not None:
        reason = F.when(F.col("lr") <= theta_lr, "lr").otherwise(reason)
    undefined = (F.col("lr").isNull() & F.lit(theta_lr is not None)) | (F.col("cr").isNull() & F.lit(theta_cr is not None))
    return got.withColumn("reason", F.when(undefined, "undefined").otherwise(reason))


def relevant_graphs(edge: DataFrame, rates: DataFrame, sensitive: str, theta_lr: float, theta_cr: float, theta_hr: float, strategy: str = "sparse", hr_rule: str = "below") -> DataFrame:
    """The staged plan: rates of all graphs, pair work for the survivors only."""
    others = rates.where(F.col("graph_id") != sensitive)
    alive = prefilter(others, theta_lr, theta_cr).select("graph_id")
    slim = edge.join(alive.union(edge.sparkSession.createDataFrame([(sensitive,)], "graph_id string")), "graph_id", "left_semi")
    return select_graphs(others, hamming(slim, sensitive, strategy), theta_lr, theta_cr, theta_hr, hr_rule)


def select_topk(quota: DataFrame, k: int) -> DataFrame:
    return quota.orderBy(F.desc("q"), "graph_id").limit(k)


def select_random(graphs: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """n graphs in the order of a hash of their rank; the seed scales the rank, so seeds give other orders."""
    ranked = graphs.select("graph_id").distinct().withColumn("i", F.row_number().over(Window.orderBy("graph_id")))
    return ranked.orderBy(portable_hash(F.col("i") * (seed * SPREAD + 1), seed), "i").limit(n).select("graph_id")


def select_manual(graphs: DataFrame, ids: list[str]) -> DataFrame:
    return graphs.select("graph_id").where(F.col("graph_id").isin(*ids)).distinct()


def select_all(graphs: DataFrame, sensitive: str) -> DataFrame:
    return graphs.select("graph_id").where(F.col("graph_id") != sensitive).distinct()


def select_bin(rates: DataFrame, measure: str, low: float, high: float) -> DataFrame:
    """Graphs whose measure lies in [low, high)."""
    return rates.where((F.col(measure) >= low) & (F.col(measure) < high))


def bins(rates: DataFrame, measure: str, width: float = 0.1) -> DataFrame:
    """Disjoint bins of all graphs: (bin, n_graphs, low, high)."""
    return rates.groupBy(F.floor(F.col(measure) / width).cast("long").alias("bin")).agg(F.count("*").alias("n_graphs"), F.min(measure).alias("low"), F.max(measure).alias("high"))
