"""Links that arrive as events: windows, deduplication, and rates kept up by state.

The functions of windows work on batch and streaming frames alike, so each stream has a batch twin.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from leakscope.sources.tables import scratch

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, per_trigger: int = 1000) -> DataFrame:
    """Event files as a stream, with event time."""
    folder, _, name = path.rpartition("/")
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", name).parquet(folder) if name.endswith(".parquet") else spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, size: str) -> DataFrame:
    return events.groupBy("event_type", F.window("ts", size).alias("w")).agg(F.count("*").alias("n"), F.sum("value").alias("total")).select("event_type", F.col("w.start").alias("start"), "n", "total")


def sliding(events: DataFrame, size: str, every: str) -> DataFrame:
    return events.groupBy("event_type", F.window("ts", size, every).alias("w")).agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def as_links(events: DataFrame) -> DataFrame:
    return events.select("ts", F.col("event_type").alias("graph_id"), "user_id", F.get_json_object("props", "$.k").cast("long").alias("value_id"))


def distinct_links(events: DataFrame, late: str | None = None) -> DataFrame:
    """Each link once; with `late`, state is dropped behind the watermark and later repeats are let through."""
    links = as_links(events)
    if late:
        return links.withWatermark("ts", late).dropDuplicatesWithinWatermark(["graph_id", "user_id", "value_id"])
    return links.drop("ts").dropDuplicates(["graph_id", "user_id", "value_id"])


def publishers(events: DataFrame, sensitive: str) -> DataFrame:
    """(user_id, graph_id, publishes): sent when a user first publishes in a graph, and again, with
    `publishes` true, for all of the user's graphs once the user publishes the sensitive one."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, flag = state.get if state.exists else ("", False)
        known = set(seen.split("\t")) if seen else set()
        new: set[str] = set()
        for f in frames:
            new |= set(f["graph_id"]) - known
        now = flag or sensitive in new
        send = (known | new) if now and not flag else new
        state.update(("\t".join(sorted(known | new)), now))
        yield pd.DataFrame({"user_id": [key[0]] * len(send), "graph_id": sorted(send), "publishes": [now] * len(send)})

    return as_links(events).select("user_id", "graph_id").groupBy("user_id").applyInPandasWithState(
        update, "user_id long, graph_id string, publishes boolean", "seen string, flag boolean", "append", GroupStateTimeout.NoTimeout
    )


def final_rates(log: DataFrame, sensitive: str) -> DataFrame:
    """Counts of hiding and publishing users of each graph, from the latest word on each (user, graph)."""
    last = log.groupBy("user_id", "graph_id").agg(F.max("publishes").alias("publishes"))
    return last.groupBy("graph_id").agg(F.count_if(~F.col("publishes")).alias("n_l_hidden"), F.count_if("publishes").alias("n_l_pub"))


def run_to_table(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None, path: str | None = None) -> DataFrame:
    """Run a stream over all input there is now, into Parquet, and read the result."""
    spark = stream.sparkSession
    path = path or scratch(spark, name)
    q = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint or scratch(spark, f"{name}-state")).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def run_complete(stream: DataFrame, name: str | None = None) -> DataFrame:
    """Run an aggregation in complete mode into a table in memory (for results of a few rows)."""
    name = name or f"mem_{uuid.uuid4().hex}"
    q = stream.writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def run_each_batch(stream: DataFrame, write: Callable[[DataFrame, int], None], checkpoint: str | None = None) -> None:
    """Hand every micro-batch of the input there is now to `write`, with its number."""
    q = stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint or scratch(stream.sparkSession, "each-state")).trigger(availableNow=True).start()
    q.awaitTermination()


def enrich(events: DataFrame, users: DataFrame) -> DataFrame:
    """A stream joined with a fixed table."""
    return events.join(users, "user_id")


def clicks_then_purchases(events: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Two streams joined on the user and a bounded distance in event time."""
    a = events.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("a"), F.col("ts").alias("ta")).withWatermark("ta", late)
    b = events.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb")).withWatermark("tb", late)
    return a.join(b, F.expr(f"u = user_id AND tb >= ta AND tb <= ta + INTERVAL {within}")).select("user_id", "a", "b")


Row = dict[str, Any]
