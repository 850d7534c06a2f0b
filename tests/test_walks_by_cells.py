"""Walks over friends by shared cells against walks over friends written as pairs."""

import os

import pytest

from leakscope import queries as own
from leakscope.operators import transitions, walks
from leakscope.plans import fixtures as fx

SF = "/root/testdata/sf0.001"
own.load()


@pytest.mark.parametrize("most", [10**6, 10])
def test_walks_by_cells_equal_walks_by_pairs(spark, monkeypatch, most):
    monkeypatch.setattr(walks, "FRIENDS", 40)
    rows = sorted({(i, i % 2, i * k % 13 + (i % 2) * 5) for i in range(50) for k in (3, 5) if i % 4} - {(1, 1, 8)})
    pairs = sorted({("friend", a, b) for a, r, c in rows for b, s, d in rows if (r, c) == (s, d) and a != b})
    some = {a for _, a, _ in pairs}
    members = spark.createDataFrame([x for x in rows if x[0] in some], "node long, region long, cell long")
    edge = spark.createDataFrame([("a", i, i % 3) for i in range(0, 50, 2)] + [("z", i, i % 2) for i in range(1, 40)], "graph_id string, user_id long, value_id long")
    q = spark.createDataFrame([("a", 1.0), ("friend", 2.5), ("z", 0.5)], "graph_id string, q double")
    trans = transitions.kernel(edge.unionByName(spark.createDataFrame(pairs, edge.schema)), q, "friend")
    starts = walks.starts_of(trans, 3)
    want = sorted((r["walk_id"], r["words"]) for r in walks.walks(trans, starts, 6, engine="join").collect())
    monkeypatch.setattr(walks, "MOST_EDGES", most)
    assert sorted((r["walk_id"], r["words"]) for r in walks.walks_by_cells(edge, members, q, "friend", starts, 6).collect()) == want


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_no_pairs_of_friends_are_written(spark, monkeypatch):
    monkeypatch.setattr(fx, "friends", None)
    assert own.QUERIES["q_walks_weighted"](spark, SF).count() == 150
