"""Learning and confidence rates of all graphs against one sensitive graph, in one pass."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leakscope.schema import EDGE, require


def learning_confidence(edge: DataFrame, users: DataFrame, sensitive: str) -> DataFrame:
    """For each graph: how many of those who hide, and of those who publish, the sensitive values publish here.

    lr is the first share and cr the second; null where nobody hides, or nobody publishes.
    """
    require(edge, EDGE)
    published = edge.where(F.col("graph_id") == sensitive).select("user_id").distinct().withColumn("pub", F.lit(True))
    everyone = users.select("user_id").distinct().join(published, "user_id", "left").select("user_id", F.coalesce("pub", F.lit(False)).alias("pub"))
    totals = everyone.agg(F.count_if("pub").alias("n_pub"), F.count_if(~F.col("pub")).alias("n_hidden"))
    links = edge.select("graph_id", "user_id").distinct().join(everyone, "user_id")
    counts = links.groupBy("graph_id").agg(F.count_if(~F.col("pub")).alias("n_l_hidden"), F.count_if("pub").alias("n_l_pub"))
    return counts.join(F.broadcast(totals)).select(  # one row
        "graph_id", "n_hidden", "n_pub", "n_l_hidden", "n_l_pub",
        F.when(F.col("n_hidden") > 0, F.col("n_l_hidden") / F.col("n_hidden")).alias("lr"), F.when(F.col("n_pub") > 0, F.col("n_l_pub") / F.col("n_pub")).alias("cr"),
    )
