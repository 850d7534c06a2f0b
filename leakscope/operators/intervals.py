"""Joins that Spark lacks or skews: by interval, by latest earlier row, by a hot key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def interval_join(left: DataFrame, right: DataFrame, key: str, ts: str, row: str, seconds: int) -> DataFrame:
    """(key, a, b): rows of one key with 0 <= right.ts - left.ts <= seconds.

    Times fall into slots of that length; a left row meets its own slot and the next, so the join is
    an equi-join on (key, slot) and no pair of distant rows is formed.
    """
    slot = lambda c: F.floor(F.unix_micros(c) / (seconds * 1_000_000)).cast("long")
    a = left.select(key, F.col(ts).alias("_ta"), F.col(row).alias("a")).withColumn("_s", F.explode(F.array(slot(F.col("_ta")), slot(F.col("_ta")) + 1)))
    b = right.select(key, F.col(ts).alias("_tb"), F.col(row).alias("b")).withColumn("_s", slot(F.col("_tb")))
    gap = F.unix_micros("_tb") - F.unix_micros("_ta")
    return a.join(b, [key, "_s"]).where((gap >= 0) & (gap <= seconds * 1_000_000)).select(key, "a", "b")


def last_before(df: DataFrame, key: str, ts: str, row: str, source: Column, wanted: Column) -> DataFrame:
    """For each wanted row the latest source row of its key before it in (ts, row) order, as `found`."""
    w = Window.partitionBy(key).orderBy(ts, row).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn("found", F.last(F.when(source, F.col(row)), ignorenulls=True).over(w)).where(wanted)


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """An inner join whose large side is spread over `salts` parts of each key.

    The copies of the small side are never broadcast: they are `salts` times what the plan takes them for,
    and a broadcast has no skew to spread.
    """
    spread = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    copies = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return spread.join(copies.hint("merge"), [key, "_salt"]).drop("_salt")
