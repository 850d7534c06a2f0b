"""Words of documents, read without an exchange but for ids that several rows bear."""

from leakscope.plans import experiments
from leakscope.plans import fixtures as fx

DOCS = [(1, "Alpha beta alpha", "en"), (2, "beta, gamma", "de"), (3, "alpha BETA", "en"), (3, "Alpha delta 7", "en"), (4, None, "en"), (None, "beta", "en"), (5, "7 8", "de")]
WORDS = {(1, "alpha"), (1, "beta"), (2, "beta"), (2, "gamma"), (3, "alpha"), (3, "beta"), (3, "delta")}


def tables(spark, path, rows):
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"{path}/documents.parquet")
    return str(path)


def test_words_are_distinct_with_repeated_ids(spark, tmp_path):
    got = [tuple(r) for r in fx.words(spark, tables(spark, tmp_path, DOCS)).select("graph_id", "user_id", "value_id").collect()]
    assert sorted(got) == sorted((f"w:{w[0]}", u, w) for u, w in WORDS)


def test_words_of_unique_ids_need_no_exchange(spark, tmp_path):
    got = fx.words(spark, tables(spark, tmp_path, [r for r in DOCS if r[0] not in (3, None)]))
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()
    assert {(r["user_id"], r["value_id"]) for r in got.collect()} == {x for x in WORDS if x[0] != 3}


def test_frequent_words_with_and_without_broadcast(spark, tmp_path, monkeypatch):
    path = tables(spark, tmp_path, DOCS)
    want = sorted((f"w:{w[0]}", u, w) for u, w in WORDS if w == "beta")
    for most in (1 << 20, 0):
        monkeypatch.setattr(experiments.rank, "BROADCAST_BYTES", most)
        edge, _ = experiments.doc_words_inputs(spark, path)
        assert sorted(tuple(r) for r in edge.where("graph_id <> 'lang'").collect()) == want
