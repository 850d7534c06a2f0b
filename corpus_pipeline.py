"""The corpus pipeline: five stages over `documents`, each one operator of leakscope.llm.

Every stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept.  All but the last
return the columns of their input.  Null and repeated ids are allowed: rows are told apart by their
id, or a hash of their text where it is null.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from leakscope.llm import base, decontaminate, mixing, near, quality, sharding

ORACLE_SQL = None  # models, similarity and sampling: tested against brute force on a fixture


def _named(docs: DataFrame) -> tuple[DataFrame, str]:
    """`docs` with one column more, and its name: the document's id, or a negative hash of its text."""
    key = base.free("_id", docs.columns)
    return docs.withColumn(key, F.coalesce(F.col("doc_id").cast("long"), -F.abs(F.xxhash64("text")) - 1)), key


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    return quality.judge(docs).where(F.col(base.free("kept", docs.columns, "q_"))).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the one with the smallest id."""
    named, key = _named(docs)
    found = near.near_duplicates(named.select(F.col(key).alias("id"), "text"), key="id", count_links=False)
    first = found.where(F.col("id") == F.col("component_id")).select(F.col("id").alias(key)).distinct()
    body = base.free("_body", named.columns)
    kept = named.join(first, key, "left_semi").withColumn(body, F.xxhash64("text"))
    return kept.dropDuplicates([key, body]).select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item, copied or paraphrased."""
    named, key = _named(docs)
    bench = base.table(spark, sf_dir, "benchmark").select("item_id", "text")
    leaks = decontaminate.matches(named.select(F.col(key).alias("id"), "text"), bench, key="id").select(F.col("id").alias(key))
    return named.join(base.stash(leaks.distinct(), "leaks"), key, "left_anti").select(*docs.columns)


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes its words: the ratio of words taken to its size, rounded
    up or down by a hash of its id so that sources keep their targets."""
    named, key = _named(docs)
    rows, _, _ = mixing.mix_sources(named.select(F.col(key).alias("id"), "source", "text"), key="id")
    ratio, times, copy = (base.free(c, named.columns) for c in ("_ratio", "_times", "_copy"))
    share = rows.groupBy(F.col("id").alias(key)).agg(F.try_divide(F.sum("taken"), F.sum("size")).alias(ratio))
    chance = F.pmod(F.xxhash64(key, F.lit(29)), F.lit(1 << 20)) / float(1 << 20)
    taken = named.join(base.stash(share, "ratio"), key).withColumn(times, F.floor(F.col(ratio) + chance).cast("int")).where(F.col(times) > 0)
    return taken.withColumn(copy, F.explode(F.sequence(F.lit(1), times))).select(*docs.columns)


def sharding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents with `shard` (of eight) and `slot` in it; `_` goes before a name that is taken."""
    placed = sharding.shard(docs)
    added = {c: base.free(f"_{c}", docs.columns) for c in ("shard", "slot")}
    return placed.select(*docs.columns, *[F.col(k).alias(base.free(c, docs.columns)) for c, k in added.items()])


Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
STAGES: list[tuple[str, Stage]] = [
    ("quality rules", quality_rules),
    ("n-gram Jaccard join", near_duplicates),
    ("benchmark decontamination", decontamination),
    ("mixing sources to target weights", mixing_sources),
    ("sharding", sharding_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; each one's result is written before the next reads it."""
    docs = base.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = base.stash(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
