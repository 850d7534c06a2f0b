"""Distances by blocks of users, against all pairs."""

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from leakscope.operators import hamming

EDGE = "graph_id string, user_id long, value_id string"


def made(spark):
    rows = [(g, u, f"{g}{(u * k + u // 7) % 11}") for g in ("a", "b", "s") for u in range(60) for k in (1, 3, 5) if (u + k) % 4]
    return spark.createDataFrame(sorted(set(rows)), EDGE)


def test_blocks_equal_all_pairs(spark, monkeypatch):
    monkeypatch.setattr(hamming, "USERS", 16)
    edge = made(spark).unionByName(made(spark).where("graph_id = 'a'").select(F.lit("c").alias("graph_id"), "user_id", F.col("user_id").cast("string").alias("value_id")).distinct())
    want = {r["graph_id"]: r for r in hamming.hamming(edge, "s", "dense").collect()}
    for way in ("blocks", "auto"):
        got = {r["graph_id"]: r for r in hamming.hamming(edge, "s", way).collect()}
        assert got.keys() == want.keys()
        assert all(abs(got[g][c] - want[g][c]) < 1e-9 for g in want for c in ("n_common", "n_pairs", "h", "m", "hr"))


def test_meeting_counts_frequent_and_rare_values(monkeypatch):
    """Both ways of counting, in one block and in two, in pieces of a few rows, against sets."""
    rng = np.random.default_rng(3)
    lists = lambda n, values, k: pa.chunked_array([pa.array([sorted(set(rng.zipf(1.5, k) % values)) for _ in range(n)], pa.list_(pa.int64()))])
    l, s = lists(60, 500, 9), lists(60, 20, 2)
    jaccard = lambda a, b: len(set(a) & set(b)) / len(set(a) | set(b))
    js, jl = ([[jaccard(a, b) for b in x.to_pylist()] for a in x.to_pylist()] for x in (s, l))
    block = lambda i, j: (hamming.sets_of(l.slice(i, j)), hamming.sets_of(s.slice(i, j)))
    sums = lambda pairs: tuple(map(sum, zip(*((abs(jl[u][v] - js[u][v]), min(js[u][v], 1 - js[u][v])) for u, v in pairs), strict=True)))
    monkeypatch.setattr(hamming, "PAIRS", 200)
    for rare in (1, 16, 1 << 20):
        monkeypatch.setattr(hamming, "RARE", rare)
        assert np.allclose(hamming.pair_sums(block(0, 60), None), sums((u, v) for u in range(60) for v in range(u + 1, 60)))
        assert np.allclose(hamming.pair_sums(block(0, 25), block(25, 35)), sums((u, v) for u in range(25) for v in range(25, 60)))


def test_no_pair_is_joined_for_a_thick_sensitive_graph(spark, monkeypatch):
    """A graph of few users met a join of all pairs of the sensitive graph, and its own few pairs decided on joins."""
    rows = [("s", u, "one") for u in range(300)] + [("a", u, f"a{u}") for u in range(300)] + [("b", 7, "b")]
    edge = spark.createDataFrame(rows, EDGE)
    want = {r["graph_id"]: r for r in hamming.hamming(edge, "s", "dense").collect()}
    joined = []
    pairs = hamming.jaccard_pairs
    monkeypatch.setattr(hamming, "jaccard_pairs", lambda e: joined.append(pairs(e).count()) or pairs(e))
    got = {r["graph_id"]: r for r in hamming.hamming(edge, "s", "auto").collect()}
    assert sum(joined) < 300
    assert got.keys() == want.keys() and all(got[g][c] == want[g][c] or abs(got[g][c] - want[g][c]) < 1e-9 for g in want for c in ("n_common", "n_pairs", "h", "m", "hr"))
