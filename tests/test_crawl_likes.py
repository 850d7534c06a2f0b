from datetime import datetime

from leakscope.operators import crawl
from leakscope.queries.surface import q_crawl_both_kinds


def test_links_of_likes_are_those_of_the_network(spark):
    likes = spark.createDataFrame([("g", 1, 7), ("g", 2, 7), ("h", 2, 8), ("h", 2, 7)], "graph_id string, user_id long, value_id long")
    nodes = spark.createDataFrame([("u:2",), ("p:7",), ("u:9",)], "a string")
    want = crawl.network(None, likes).join(nodes, "a", "left_semi").select("a", "b")
    assert sorted(crawl.links_of_likes(likes)(nodes).collect()) == sorted(want.collect())


def test_crawl_over_both_kinds_uses_every_purchase(spark, tmp_path):
    """Purchases that were not returned are likes too: the product and, by way of it, another customer are reached."""
    day, other = datetime(2024, 1, 1), datetime(2024, 1, 2)
    tables = {
        "customer": ([(1, 0), (2, 0), (3, 5)], "c_custkey long, c_nationkey int"),
        "orders": ([(1, 1, day), (2, 2, day), (3, 3, other)], "o_orderkey long, o_custkey long, o_orderdate timestamp"),
        "lineitem": ([(1, 70, 1, "N"), (3, 70, 1, "A")], "l_orderkey long, l_partkey long, l_suppkey long, l_returnflag string"),
        "part": ([(70, "Brand#1", "T", 1)], "p_partkey long, p_brand string, p_type string, p_size int"),
    }
    for name, (rows, kind) in tables.items():
        spark.createDataFrame(rows, kind).write.parquet(str(tmp_path / f"{name}.parquet"))
    got = {r["node"]: r["dist"] for r in q_crawl_both_kinds(spark, str(tmp_path)).collect()}
    assert got == {"u:1": 0, "u:2": 1, "p:70": 1, "u:3": 2}
