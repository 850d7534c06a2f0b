"""A handful of queries against their SQL, and plans that must keep their shape."""

import os

import duckdb
import pytest

from leakscope import queries as own
from leakscope.operators import hamming
from leakscope.plans import fixtures as fx

SF = "/root/testdata/sf0.001"
own.load()
SOME = ["q_rates", "q_hamming_rate", "q_walks_join", "q_rollup_edges", "q_interval_join", "q_stream_links", "q_asof_last_value", "q_walks_weighted", "q_transitions_friend", "q_stream_late", "q_selection_auc"]


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = own.QUERIES[name](spark, SF)
    want = con.sql(own.ORACLE[name])
    order = [want.columns.index(c) for c in got.columns]
    key = lambda row: tuple(f"{x:.5g}" if isinstance(x, float) else str(x) for x in row)
    assert sorted(key(r) for r in got.collect()) == sorted(key([r[i] for i in order]) for r in want.fetchall())


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_sparse_distance_forms_no_product(spark):
    edge = fx.purchases(spark, SF)
    plan = hamming.hamming(edge, fx.SENSITIVE)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_scan_reads_only_what_it_needs(spark):
    plan = own.QUERIES["q_scan_project"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "l_shipdate" not in plan
