"""Friends by the cells they share against friends written as pairs."""

import os

import pytest

from leakscope import queries as own
from leakscope.operators import baselines, cells, graphs
from leakscope.plans import fixtures as fx

SF = "/root/testdata/sf0.001"
own.load()


@pytest.fixture
def town(spark, monkeypatch):
    monkeypatch.setattr(cells, "SLICE", 7)
    monkeypatch.setattr(cells, "MATRIX_BYTES", 100)
    rows = sorted({(3 * i, i % 2, i * k % 13 + (i % 2) * 5) for i in range(50) for k in (3, 5, 7) if i % 4})
    members = spark.createDataFrame(rows, "node long, region long, cell long")
    pairs = sorted({(a, b) for a, r, c in rows for b, s, d in rows if (r, c) == (s, d) and a < b})
    return members, spark.createDataFrame(pairs, "u long, v long")


def test_common_friends_by_cells(town):
    members, pairs = town
    got = sorted(map(tuple, cells.common_friends(members).collect()))
    assert len(got) > 50 and got == sorted(map(tuple, graphs.common_friends(pairs).select("u", "v", "n").collect()))


def test_votes_by_cells(spark, town):
    members, pairs = town
    edge = spark.createDataFrame([(u, v) for u in range(0, 200, 2) for v in range(9) if (u * 7 + v) % 5 == 0], "user_id long, value_id long")
    got = sorted(map(tuple, cells.neighbor_vote(members, edge).collect()))
    assert len(got) > 50 and got == sorted(map(tuple, baselines.neighbor_vote(pairs, edge).collect()))


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
@pytest.mark.parametrize("name", ["q_common_friends", "q_neighbor_vote"])
def test_no_pairs_of_friends_are_formed(spark, monkeypatch, name):
    monkeypatch.setattr(fx, "friends", None)
    assert own.QUERIES[name](spark, SF).count() >= 0
