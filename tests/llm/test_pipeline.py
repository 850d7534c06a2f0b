"""The pipeline on a small folder of tables, against each stage's own definition."""

import collections

import corpus_pipeline
from pyspark.sql import functions as F

from leakscope.llm import decontaminate, near


def test_pipeline(spark, docs, tmp_path):
    docs.coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    leak = docs.where("doc_id = 20").first()["text"]
    spark.createDataFrame([(1, " ".join(leak.split()[:25]))], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    ids = collections.Counter(r["doc_id"] for r in got)
    assert got and set(got[0].asDict()) == {*docs.columns, "shard", "slot"}
    assert 20 not in ids and not ids.keys() & {71, 72, 73, 74, 70} and max(ids.values()) <= 3
    group = {r["doc_id"] for r in near.near_duplicates(docs.where("doc_id is not null").select("doc_id", "text")).collect() if r["component_id"] == 5}
    assert len(group) == 11 and len(ids.keys() & group) <= 1
    for s in range(8):
        slots = sorted(r["slot"] for r in got if r["shard"] == s)
        assert slots == list(range(len(slots)))


def test_pipeline_with_clashing_names_and_without_rows(spark, docs, tmp_path):
    own = ["shard", "slot", "_id", "_body", "_ratio", "_times", "_copy", "kept", "q_kept", "_shard", "size", "label"]
    wide = docs.where("doc_id is null or doc_id < 30").withColumns({c: F.concat(F.lit(f"{c} "), F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))) for c in own})
    wide.coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, None), (2, "")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = corpus_pipeline.run(spark, str(tmp_path))
    assert got.columns[: len(wide.columns)] == wide.columns and len({c.lower() for c in got.columns}) == len(wide.columns) + 2
    rows = got.collect()
    assert len(rows) > 10 and all(r[c] == f"{c} {'none' if r['doc_id'] is None else r['doc_id']}" for r in rows for c in own)
    docs.where("false").coalesce(1).write.parquet(str(tmp_path / "none" / "documents.parquet"))
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "none" / "benchmark.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path / "none")).count() == 0


def test_decontamination_stage_is_fitted_on_every_document(spark, docs, tmp_path, monkeypatch):
    many = spark.range(21_000).select(F.col("id").alias("doc_id"), F.concat_ws(" ", F.lit("some words"), F.col("id").cast("string")).alias("text"))  # one passage each
    spark.createDataFrame([(1, "alpha beta gamma delta epsilon")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    seen, real = [], decontaminate.sketch
    monkeypatch.setattr(decontaminate, "sketch", lambda *a: seen.append(real(*a)) or seen[-1])
    assert corpus_pipeline.decontamination(spark, many, str(tmp_path)).count() == 21_000 == seen[0][1]
