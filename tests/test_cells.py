"""Links given as cells that nodes share."""

from leakscope.operators import crawl
from leakscope.operators.graphs import reach_upwards


def test_chain_of_any_length_is_reached(spark):
    rows = [(i, j) for j in range(62) for i in (j, j + 1)] + [(200, 100), (201, 100)]
    got = reach_upwards(spark.createDataFrame(rows, "node long, cell long"))
    assert sorted(r.node for r in got.collect()) == list(range(63))  # 62 steps; a recursion bounded at 60 lost two nodes
    assert [r.node for r in reach_upwards(spark.createDataFrame([], "node long, cell long")).collect()] == [None]


def test_sinks_by_cells_equal_sinks_by_links(spark):
    cells = [(i, i * k % 17) for i in range(40) for k in (3, 5) if i % 4]
    members = spark.createDataFrame(sorted(set(cells)), "node long, cell long")
    links = [(a, b) for a, c in set(cells) for b, d in set(cells) if c == d and a != b]
    known = spark.createDataFrame(sorted(set(links)), "a long, b long")
    done = known.selectExpr("a as node").distinct().where("node % 7 <> 0")
    for radius in (0, 1, 2):
        assert sorted(crawl.sinks_of_groups(done, members, radius).collect()) == sorted(crawl.sinks(done, known, radius).collect())


def test_crawl_by_cells_equals_crawl_by_links(spark):
    cells = sorted({(f"u:{i}", i * k % 13) for i in range(40) for k in (3, 5) if i % 4} | {("u:1", 40), ("u:2", 40), ("u:1", 41), ("u:2", 41), ("u:1", 42), ("u:2", 42)})
    members = spark.createDataFrame(cells, "node string, cell long")
    links = sorted({(a, b) for a, c in cells for b, d in cells if c == d and a != b})
    net = spark.createDataFrame(links, "a string, b string")
    want = net.groupBy("a").count().orderBy("count", ascending=False).first()["count"]
    names = sorted(a for a in {a for a, _ in links} if sum(x == a for x, _ in links) == want)
    target = crawl.most_linked(members)
    assert target == names[0]
    got = [sorted(crawl.crawl(x, target, d=2, n_c=8, batch=8).collect()) for x in (net, crawl.links_of_groups(members))]
    assert got[0] == got[1] and len(got[0]) > 1
