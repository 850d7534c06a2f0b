"""Operator 6, mixing sources to target weights by sampled blocks.

The words of each source, its rows in a pseudorandom but fixed order, are packed end to end into
blocks of a fixed number of words; a row lies in one block or several, and a block holds pieces of
rows.  The mix consists of output shards of a fixed number of slots.  For each shard, a generator
seeded by the shard's number draws how many slots each source gets: the whole part of its expected
count, and a multinomial draw for what is left over.  Slots of a source are numbered through all
shards and mapped to its blocks by a keyed permutation (a Feistel network with cycle walking), once
round after the other, so a block comes up at most once a round.  Blocks and slots meet in a join on
(source, block).

Targets: each source's share of all words by weight, at most `most` times its size, what is over
being shared anew by weight until no source is above.  Slots of a source never exceed `most` rounds.

Defined results: null text has size 0 and takes 0 words; a null source is a source of its own, last
in order; repeated rows are separate rows; an empty table gives no row; empty sources have target 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from leakscope.llm.base import U64, buckets_for, free, mix, stash, table, text_or_empty

WEIGHTS = (1, 2, 3)


def word_count(text: Column) -> Column:
    """Words of a text, counted by the JVM without splitting it."""
    return F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def targets(sources: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: float = 3.0) -> DataFrame:
    """(source, source_size, weight, target) from (source, source_size).

    Closed form of the resharing: with sources in order of cap per weight, the level is the rest of
    the words over the rest of the weight at the first source whose cap is not below it.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    ranked = sources.withColumn("_i", F.row_number().over(order) - 1)
    ranked = ranked.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.col("_i") % len(weights) + 1).cast("int")).cast("double"))
    ranked = ranked.withColumn("_cap", most * F.col("source_size").cast("double"))
    by_level = Window.orderBy(F.col("_cap") / F.col("weight"), "_i")
    before = by_level.rowsBetween(Window.unboundedPreceding, -1)
    onward = by_level.rowsBetween(0, Window.unboundedFollowing)
    total = F.sum("source_size").over(Window.partitionBy())
    level = (total - F.coalesce(F.sum("_cap").over(before), F.lit(0.0))) / F.sum("weight").over(onward)
    leveled = ranked.withColumn("_level", level)
    fits = F.when(F.col("_cap") >= F.col("_level") * F.col("weight"), F.col("_level"))
    first = F.first(fits, ignorenulls=True).over(Window.orderBy(F.col("_cap") / F.col("weight"), "_i").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return leveled.withColumn("_at", first).select(
        "source", "source_size", "weight", F.coalesce(F.least("_cap", F.col("_at") * F.col("weight")), F.lit(0.0)).alias("target")
    )


def permuted(index: np.ndarray, n: np.ndarray, key: np.ndarray, rounds: int = 6) -> np.ndarray:
    """A pseudorandom permutation of [0, n) for each (n, key), at `index`; all three are arrays."""
    bits = np.maximum(1, (np.ceil(np.log2(np.maximum(n, 2))).astype(np.int64) + 1) // 2).astype(U64)
    mask = (U64(1) << bits) - U64(1)
    out, left = index.astype(U64), np.ones(len(index), bool)
    while left.any():
        x, b, m, k = out[left], bits[left], mask[left], key[left]
        hi, lo = x >> b, x & m
        for r in range(rounds):
            hi, lo = lo, hi ^ (mix(lo + k * U64(2 * r + 1)) & m)
        out[left] = (hi << b) | lo
        left[left] = out[left] >= n[left].astype(U64)
    return out.astype(np.int64)


def _draw(spark: SparkSession, plan: DataFrame, slots: int, shard_slots: int, seed: int, most: int) -> DataFrame:
    """(source, block, n): how often each block comes up, from the draws of all shards.

    `plan` has (source id, blocks, share); it is held by every task, one row a source.
    """
    rows = plan.orderBy("_sid").collect()
    share = np.array([r["share"] for r in rows])
    blocks = np.array([r["blocks"] for r in rows], np.int64)
    shards = -(-slots // shard_slots)
    if not shards or not len(rows):
        return spark.createDataFrame([], "_sid int, block long, n long")

    def counts(shard: int) -> np.ndarray:
        n = min(shard_slots, slots - shard * shard_slots)
        expected = n * share
        sure = np.floor(expected).astype(np.int64)
        rest = n - int(sure.sum())
        if rest > 0:
            odds = expected - sure
            sure = sure + np.random.Generator(np.random.Philox(key=[seed, shard])).multinomial(rest, odds / odds.sum())
        return sure

    def deal(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for shard, sid, first, n in frame.itertuples(index=False):
                at = np.arange(first, first + n)
                total = np.full(len(at), blocks[sid])
                rounds = at // blocks[sid]
                key = mix(np.full(len(at), seed, U64) + U64(sid * 0x9E3779B97F4A7C15 % (1 << 64)) + rounds.astype(U64) * U64(0xD6E8FEB86659FD93))
                yield pd.DataFrame({"shard": shard, "_sid": sid, "block": permuted(at % blocks[sid], total, key), "round": rounds})[lambda d: d["round"] < most]

    def draws(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for shard in frame["id"]:
                c = counts(int(shard))
                yield pd.DataFrame({"shard": int(shard), "_sid": np.arange(len(c)), "n": c})

    parts = max(1, min(shards, 2 * spark.sparkContext.defaultParallelism))
    drawn = spark.range(0, shards, 1, parts).mapInPandas(draws, "shard long, _sid int, n long")
    before = Window.partitionBy("_sid").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    placed = drawn.select("shard", "_sid", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"), "n").where("n > 0")
    return placed.repartition(parts, "shard").mapInPandas(deal, "shard long, _sid int, block long, round long")


def mix_sources(
    df: DataFrame, source: str = "source", text: str = "text", key: str = "doc_id", block: int = 64, shard_slots: int = 65536, seed: int = 7, most: int = 3
) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows, slots, plan).

    rows: key, source, `_row` (hash of the row), size, source_size, target and words taken.
    slots: shard, source id and block of every slot of the mix, in the order of their draw.
    plan: source id, source, source_size, weight, target, blocks.
    """
    spark = df.sparkSession
    parts = buckets_for(df, 16 << 20, 64)
    slim = df.select(
        F.col(key).alias("_key"), F.col(source).alias("source"), word_count(text_or_empty(text)).alias("size"),
        F.xxhash64(F.coalesce(F.col(key).cast("string"), F.lit("\0")), F.lit(seed)).alias("_order"), F.xxhash64(text).alias("_body"),
    )
    slim = stash(slim.withColumn("_bucket", F.pmod("_order", F.lit(parts)).cast("int")), "sizes")
    per = slim.groupBy("source", "_bucket").agg(F.sum("size").alias("words"))
    sized = targets(per.groupBy("source").agg(F.sum("words").alias("source_size")), most=float(most))
    total = F.sum("target").over(Window.partitionBy())
    plan = stash(
        sized.select(
            (F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1).cast("int").alias("_sid"), "source", "source_size", "weight", "target",
            F.ceil(F.col("source_size") / block).cast("long").alias("blocks"), F.coalesce(F.col("target") / total, F.lit(0.0)).alias("share"),
        ), "plan",
    )
    words = plan.agg(F.sum("target")).first()[0] or 0.0
    slots = stash(_draw(spark, plan, int(round(words / block)), shard_slots, seed, most), "slots")
    before = Window.partitionBy("source").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    firsts = per.select("source", "_bucket", F.coalesce(F.sum("words").over(before), F.lit(0)).alias("_first"))
    inside = Window.partitionBy("source", "_bucket").orderBy("_order", F.col("_key").asc_nulls_first(), "_body", "size").rowsBetween(Window.unboundedPreceding, 0)
    placed = slim.withColumns({"_upto": F.sum("size").over(inside), "_nth": F.row_number().over(inside)})
    placed = placed.join(firsts.withColumnRenamed("source", "_s").withColumnRenamed("_bucket", "_b"), F.col("source").eqNullSafe(F.col("_s")) & (F.col("_bucket") == F.col("_b")))
    small = plan.select("_sid", F.col("source").alias("_s2"), "source_size", "target")
    placed = placed.join(small, F.col("source").eqNullSafe(F.col("_s2"))).select(
        "_key", "source", "_sid", "size", "source_size", "target", "_body", F.col("_bucket"), "_nth",
        (F.col("_first") + F.col("_upto") - F.col("size")).alias("_from"), (F.col("_first") + F.col("_upto")).alias("_to"),
    )
    pieces = placed.where("size > 0").select(
        "*", F.explode(F.sequence(F.expr(f"_from div {block}"), F.expr(f"(_to - 1) div {block}"))).alias("block")
    ).withColumn("_in", F.least("_to", (F.col("block") + 1) * block) - F.greatest("_from", F.col("block") * block))
    times = slots.groupBy("_sid", "block").agg(F.count("*").alias("n"))
    got = pieces.join(times, ["_sid", "block"]).groupBy("_sid", "_bucket", "_nth").agg(F.sum(F.col("_in") * F.col("n")).alias("_taken"))
    rows = placed.join(got, ["_sid", "_bucket", "_nth"], "left").select(
        F.col("_key").alias(key), *[F.col(c).alias(free(c, [key])) for c in ("source", "_body", "size", "source_size", "target")],
        F.coalesce("_taken", F.lit(0)).cast("long").alias(free("taken", [key])),
    )
    return rows, slots, plan


def op6_multinomial_block_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _, _ = mix_sources(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return rows.select("doc_id", "size", "source_size", "target", "taken", "source")
