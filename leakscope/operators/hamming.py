"""Jaccard similarity of users within a graph, and how far two graphs' similarities differ.

With n common users there are n(n-1)/2 pairs.  A pair without a shared value in either graph adds 0
to the distance and 1 to its maximum, so both follow from the pairs that share a value (`sparse`).
For graphs whose users have one value each, they follow from class sizes (`contingency`), and no pair
is ever formed.  Where most pairs of a graph share a value, they are counted between two blocks of users
within a task, by matrix products instead of joins (`blocks`); `auto` decides so graph by graph.  `dense` forms all pairs and
serves as the truth in tests; the two samplers bound the work where exact pairs are too many.
"""

from __future__ import annotations

import pickle
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leakscope.functions.portable import MODULUS, portable_hash
from leakscope.operators.graphs import pair_cost
from leakscope.sources.tables import materialise


def jaccard_pairs(edge: DataFrame) -> DataFrame:
    """(graph_id, u, v, inter, j) of all pairs u < v that share a value."""
    deg = edge.groupBy("graph_id", "user_id").agg(F.count("*").alias("d"))
    a = edge.select("graph_id", "value_id", F.col("user_id").alias("u"))
    b = edge.select("graph_id", "value_id", F.col("user_id").alias("v"))
    met = a.join(b, ["graph_id", "value_id"]).where("u < v").groupBy("graph_id", "u", "v").agg(F.count("*").alias("inter"))
    du = deg.select("graph_id", F.col("user_id").alias("u"), F.col("d").alias("du"))
    dv = deg.select("graph_id", F.col("user_id").alias("v"), F.col("d").alias("dv"))
    return met.join(du, ["graph_id", "u"]).join(dv, ["graph_id", "v"]).select("graph_id", "u", "v", "inter", (F.col("inter") / (F.col("du") + F.col("dv") - F.col("inter"))).alias("j"))


def common_users(edge: DataFrame, sensitive: str) -> DataFrame:
    """(graph_id, user_id): publishers of each learning graph who publish the sensitive one too."""
    pub = edge.where(F.col("graph_id") == sensitive).select("user_id").distinct()
    return edge.where(F.col("graph_id") != sensitive).select("graph_id", "user_id").distinct().join(pub, "user_id", "left_semi")


def _finish(n: DataFrame, sums: DataFrame) -> DataFrame:
    """n: (graph_id, n_common); sums: (graph_id, h, less), less being the sum of min(js, 1 - js)."""
    pairs = F.col("n_common") * (F.col("n_common") - 1) / 2
    m = pairs - F.coalesce("less", F.lit(0.0))
    h = F.coalesce("h", F.lit(0.0))
    return n.join(sums, "graph_id", "left").select("graph_id", "n_common", pairs.cast("long").alias("n_pairs"), h.alias("h"), m.alias("m"), F.when(m > 0, h / m).alias("hr"))


def _sparse_sums(edge: DataFrame, sensitive: str, common: DataFrame) -> DataFrame:
    """(graph_id, h, less) of the graphs of `common`, from pairs with a shared value only."""
    learning = edge.where(F.col("graph_id") != sensitive).join(common, ["graph_id", "user_id"], "left_semi")
    of_l = jaccard_pairs(learning).select("graph_id", "u", "v", F.col("j").alias("jl"))
    own = edge.where(F.col("graph_id") == sensitive).join(common.select("user_id").distinct(), "user_id", "left_semi")
    of_s = jaccard_pairs(own.select(*edge.columns)).select("u", "v", F.col("j").alias("js"))
    cu = common.select("graph_id", F.col("user_id").alias("u"))
    cv = common.select("graph_id", F.col("user_id").alias("v"))
    of_s = of_s.join(cu, "u").join(cv, ["graph_id", "v"])
    both = of_l.join(of_s, ["graph_id", "u", "v"], "full").select("graph_id", F.coalesce("jl", F.lit(0.0)).alias("jl"), F.coalesce("js", F.lit(0.0)).alias("js"))
    return both.groupBy("graph_id").agg(F.sum(F.abs(F.col("jl") - F.col("js"))).alias("h"), F.sum(F.least("js", 1 - F.col("js"))).alias("less"))


def hamming_sparse(edge: DataFrame, sensitive: str) -> DataFrame:
    """Exact, from pairs with a shared value only."""
    common = common_users(edge, sensitive)
    return _finish(common.groupBy("graph_id").agg(F.count("*").alias("n_common")), _sparse_sums(edge, sensitive, common))


#: Users of a block; the pairs of two blocks are one task's.
USERS = 8192
#: Pairs of users whose similarities are held at a time.
PAIRS = 1 << 19
#: Adding one pair that shares a rare value costs about so many times a pair's part of a matrix product.
RARE = 1024
#: Tasks that the pairs of blocks are dealt to.
TASKS = 2000


class Sets(NamedTuple):
    """Sets of values by place: those of user i are code[start[i]:start[i + 1]], places in `names`."""

    start: np.ndarray
    code: np.ndarray
    names: pa.Array


def sets_of(lists: pa.ChunkedArray) -> Sets:
    x = pa.chunked_array(lists).combine_chunks()
    code = x.flatten().dictionary_encode()
    start = x.offsets.to_numpy()
    return Sets((start - start[0]).astype(np.int64), code.indices.to_numpy().astype(np.int32), code.dictionary)


class Meeting:
    """How many values the users of two blocks share, some rows at a time: values that many hold by a matrix
    product, the others by their holders."""

    def __init__(self, a: Sets, b: Sets) -> None:
        joint = pa.concat_arrays([a.names, b.names]).dictionary_encode()
        place = joint.indices.to_numpy()
        size = len(joint.dictionary)
        ca, cb = place[: len(a.names)][a.code], place[len(a.names) :][b.code]
        self.da, self.db = np.diff(a.start).astype(np.float32), np.diff(b.start).astype(np.float32)
        ra, rb = np.repeat(np.arange(len(self.da)), np.diff(a.start)), np.repeat(np.arange(len(self.db)), np.diff(b.start))
        held = np.bincount(ca, minlength=size) * np.bincount(cb, minlength=size)
        thick = held * RARE > len(self.da) * len(self.db)
        column = np.cumsum(thick) - 1
        self.left, self.right = (np.zeros((n, int(thick.sum())), np.float32) for n in (len(self.da), len(self.db)))
        for matrix, row, code in ((self.left, ra, ca), (self.right, rb, cb)):
            some = thick[code]
            matrix[row[some], column[code[some]]] = 1
        rare = (held > 0) & ~thick
        some = rare[ca]
        self.rare = ca[some].tolist()
        self.of_row = np.searchsorted(ra[some], np.arange(len(self.da) + 1)).tolist()
        some = rare[cb]
        order = np.argsort(cb[some], kind="stable")
        self.who = rb[some][order]
        self.at = np.searchsorted(cb[some][order], np.arange(size + 1)).tolist()

    def jaccard(self, lo: int, hi: int, first: int) -> np.ndarray:
        """Similarities of the rows lo to hi with the columns from `first` on."""
        n = self.left[lo:hi] @ self.right[first:].T
        for i in range(lo, hi):
            mine = [self.who[self.at[c] : self.at[c + 1]] for c in self.rare[self.of_row[i] : self.of_row[i + 1]]]
            if mine:
                who = np.concatenate(mine)
                if len(who) * 8 < len(self.db):
                    np.add.at(n[i - lo], who[who >= first] - first, np.float32(1))
                else:
                    n[i - lo] += np.bincount(who, minlength=len(self.db))[first:].astype(np.float32)
        either = np.add.outer(self.da[lo:hi], self.db[first:])
        return np.divide(n, np.subtract(either, n, out=either), dtype=np.float64)


def pair_sums(a: tuple[Sets, Sets], b: tuple[Sets, Sets] | None) -> tuple[float, float]:
    """(h, less) over the pairs of users of two blocks, or of one; a block has its sets of both graphs."""
    of_l, of_s = (Meeting(x, y) for x, y in zip(a, b or a, strict=True))
    rows, columns = len(of_l.da), len(of_l.db)
    h = less = 0.0
    step = max(1, PAIRS // max(1, columns))
    for lo in range(0, rows, step):
        hi = min(rows, lo + step)
        first = 0 if b else lo
        js = of_s.jaccard(lo, hi, first)
        away = of_l.jaccard(lo, hi, first)
        np.abs(np.subtract(away, js, out=away), out=away)
        small = np.minimum(js, 1 - js, out=js)
        h, less = h + float(away.sum()), less + float(small.sum())
        if not b:  # each pair once, none with itself
            h, less = (total - float(np.tril(x[:, : hi - lo]).sum()) for total, x in ((h, away), (less, small)))
    return h, less


def _block_sums(edge: DataFrame, sensitive: str, common: DataFrame) -> DataFrame:
    """The same, two blocks of users against each other within a task: no row is made for a pair.  A block's sets
    are packed into one row, which goes to as many tasks as its graph has blocks."""
    sets = edge.groupBy("graph_id", "user_id").agg(F.collect_set("value_id").alias("x"))
    s = sets.where(F.col("graph_id") == sensitive).select("user_id", F.col("x").alias("s"))
    n = materialise(common.groupBy("graph_id").agg(F.ceil(F.count("*") / USERS).cast("int").alias("_n")), "blocks")
    rows = sets.join(common, ["graph_id", "user_id"], "left_semi").join(s, "user_id").join(n, "graph_id")
    rows = rows.select("graph_id", F.pmod(F.xxhash64("user_id"), "_n").cast("int").alias("_own"), "x", "s")
    kind = f"graph_id {dict(edge.dtypes)['graph_id']}"

    def pack(key: tuple, t: pa.Table) -> pa.Table:
        raw = pickle.dumps((sets_of(t["x"]), sets_of(t["s"])), protocol=5)
        return pa.table({"graph_id": pa.array([key[0].as_py()], key[0].type), "_own": pa.array([key[1].as_py()], pa.int32()), "sets": pa.array([raw], pa.binary())})

    def compare(key: tuple, t: pa.Table) -> pa.Table:
        h = less = 0.0
        blocks = dict(zip(t["_own"].to_pylist(), t["sets"].to_pylist(), strict=True))
        lo, hi = key[1].as_py(), key[2].as_py()
        if lo in blocks and hi in blocks:  # a block may have no user
            h, less = pair_sums(pickle.loads(blocks[lo]), pickle.loads(blocks[hi]) if lo != hi else None)
        return pa.table({"graph_id": pa.array([key[0].as_py()], key[0].type), "h": [h], "less": [less]})

    packed = materialise(rows.groupBy("graph_id", "_own").applyInArrow(pack, f"{kind}, _own int, sets binary"), "packed")
    met = packed.join(F.broadcast(n), "graph_id").withColumn("_other", F.explode(F.sequence(F.lit(0), F.col("_n") - 1)))  # a row a graph
    met = met.select("graph_id", F.least("_own", "_other").alias("_lo"), F.greatest("_own", "_other").alias("_hi"), "_own", "sets")
    tasks = n.agg(F.sum(F.expr("cast(_n as long) * (_n + 1) div 2"))).first()[0] or 1
    met = met.repartition(min(tasks, TASKS), "graph_id", "_lo", "_hi")
    parts = met.groupBy("graph_id", "_lo", "_hi").applyInArrow(compare, f"{kind}, h double, less double")
    return parts.groupBy("graph_id").agg(F.sum("h").alias("h"), F.sum("less").alias("less"))


def hamming_blocks(edge: DataFrame, sensitive: str) -> DataFrame:
    """Exact, by blocks of users."""
    common = materialise(common_users(edge, sensitive), "common")
    return _finish(common.groupBy("graph_id").agg(F.count("*").alias("n_common")), _block_sums(edge, sensitive, common))


#: A joined pair costs about so many times a pair counted in a block.
JOINED = 50


def hamming_auto(edge: DataFrame, sensitive: str) -> DataFrame:
    """Exact: `blocks` for graphs most of whose pairs share a value in either graph, `sparse` for the others."""
    common = materialise(common_users(edge, sensitive), "common")
    own = edge.where(F.col("graph_id") == sensitive)
    slim = materialise(edge.where(F.col("graph_id") != sensitive).join(common, ["graph_id", "user_id"], "left_semi"), "slim")
    n = common.groupBy("graph_id").agg(F.count("*").alias("n_common"))
    likes = common.join(own.select("user_id", "value_id"), "user_id").groupBy("graph_id", "value_id").agg(F.count("*").alias("d"))
    likes = likes.groupBy("graph_id").agg(F.sum(F.expr("d * (d - 1) div 2")).alias("n_own"))
    cost = pair_cost(slim).join(likes, "graph_id").select("graph_id", ((F.col("n_shared") + F.col("n_own")) * JOINED >= F.col("n_pairs")).alias("thick"))
    kinds = materialise(cost, "kinds")
    ways = {True: _block_sums, False: _sparse_sums}
    sums = None
    for thick in sorted(r["thick"] for r in kinds.select("thick").distinct().collect()):
        some = kinds.where(F.col("thick") == thick).select("graph_id")
        mine = slim.join(some, "graph_id", "left_semi").unionByName(own.select(*slim.columns))
        one = ways[thick](mine, sensitive, common.join(some, "graph_id", "left_semi"))
        sums = one if sums is None else sums.unionByName(one)
    return _finish(n, _sparse_sums(edge, sensitive, common) if sums is None else sums)


def hamming_dense(edge: DataFrame, sensitive: str) -> DataFrame:
    """All pairs of common users; for small graphs and as truth."""
    sets = edge.groupBy("graph_id", "user_id").agg(F.collect_set("value_id").alias("x"))
    s = sets.where(F.col("graph_id") == sensitive).select("user_id", F.col("x").alias("s"))
    rows = sets.where(F.col("graph_id") != sensitive).join(s, "user_id")
    a, b = rows.toDF("user_a", "graph_id", "xa", "sa"), rows.toDF("user_b", "graph_id", "xb", "sb")
    j = lambda p, q: F.size(F.array_intersect(p, q)) / F.size(F.array_union(p, q))
    pairs = a.join(b, "graph_id").where("user_a < user_b").select("graph_id", j("xa", "xb").alias("jl"), j("sa", "sb").alias("js"))
    sums = pairs.groupBy("graph_id").agg(F.sum(F.abs(F.col("jl") - F.col("js"))).alias("h"), F.sum(F.least("js", 1 - F.col("js"))).alias("less"))
    return _finish(rows.groupBy("graph_id").agg(F.count("*").alias("n_common")), sums)


def hamming_contingency(edge: DataFrame, sensitive: str) -> DataFrame:
    """Exact for graphs and sensitive graphs in which each user has one value: from class sizes."""
    s = edge.where(F.col("graph_id") == sensitive).select("user_id", F.col("value_id").alias("a"))
    rows = edge.where(F.col("graph_id") != sensitive).join(s, "user_id").groupBy("graph_id", "a", F.col("value_id").alias("b")).agg(F.count("*").alias("n"))
    two = lambda c: F.col(c) * (F.col(c) - 1) / 2
    cells = rows.groupBy("graph_id").agg(F.sum(two("n")).alias("ab"), F.sum("n").alias("n_common"))
    by_a = rows.groupBy("graph_id", "a").agg(F.sum("n").alias("n")).groupBy("graph_id").agg(F.sum(two("n")).alias("sa"))
    by_b = rows.groupBy("graph_id", "b").agg(F.sum("n").alias("n")).groupBy("graph_id").agg(F.sum(two("n")).alias("sb"))
    got = cells.join(by_a, "graph_id").join(by_b, "graph_id")
    return _finish(got.select("graph_id", "n_common"), got.select("graph_id", (F.col("sa") + F.col("sb") - 2 * F.col("ab")).alias("h"), F.lit(0.0).alias("less")))


def hamming_user_sample(edge: DataFrame, sensitive: str, users: int, seed: int = 5) -> DataFrame:
    """Exact on the users whose hashes are smallest; the same users for all graphs."""
    pub = edge.where(F.col("graph_id") == sensitive).select("user_id").distinct()
    kept = pub.orderBy(portable_hash(F.col("user_id"), seed), "user_id").limit(users)
    return hamming_sparse(edge.join(kept, "user_id", "left_semi"), sensitive)


def hamming_pair_sample(edge: DataFrame, sensitive: str, pairs: int, seed: int = 5) -> DataFrame:
    """From so many pairs a graph, drawn by hash; work doesn't depend on the number of users.

    By Hoeffding's bound the mean of n draws is within eps with probability 1 - delta for
    n = ln(2 / delta) / (2 eps^2); as the mean maximum is at least a half, the ratio is within
    2 eps (1 + hr).
    """
    from pyspark.sql import Window

    common = materialise(common_users(edge, sensitive), "common")
    n = common.groupBy("graph_id").agg(F.count("*").alias("n_common"))
    place = common.withColumn("i", F.row_number().over(Window.partitionBy("graph_id").orderBy("user_id")) - 1)
    draws = n.where("n_common > 1").select("graph_id", "n_common", F.explode(F.sequence(F.lit(0), F.lit(pairs - 1))).alias("k"))
    h = lambda x, s: portable_hash(portable_hash(F.col("k") * 2 + x, s), s + 1)
    draws = draws.select("graph_id", "k", (h(0, seed) % F.col("n_common")).alias("iu"), "n_common", h(1, seed).alias("r"))
    draws = draws.select("graph_id", "k", "iu", ((F.col("iu") + 1 + F.col("r") % (F.col("n_common") - 1)) % F.col("n_common")).alias("iv"))
    at = lambda c, name: place.select("graph_id", F.col("i").alias(c), F.col("user_id").alias(name))
    met = draws.join(at("iu", "u"), ["graph_id", "iu"]).join(at("iv", "v"), ["graph_id", "iv"])
    sets = edge.groupBy("graph_id", "user_id").agg(F.collect_set("value_id").alias("x"))
    s = sets.where(F.col("graph_id") == sensitive)
    for side in ("u", "v"):
        met = met.join(sets.select("graph_id", F.col("user_id").alias(side), F.col("x").alias(f"l{side}")), ["graph_id", side])
        met = met.join(s.select(F.col("user_id").alias(side), F.col("x").alias(f"s{side}")), side)
    j = lambda p, q: F.size(F.array_intersect(p, q)) / F.size(F.array_union(p, q))
    js = j("su", "sv")
    sums = met.groupBy("graph_id").agg(F.avg(F.abs(j("lu", "lv") - js)).alias("mh"), F.avg(F.greatest(js, 1 - js)).alias("mm"))
    total = F.col("n_common") * (F.col("n_common") - 1) / 2
    return n.join(sums, "graph_id", "left").select(
        "graph_id", "n_common", total.cast("long").alias("n_pairs"), (total * F.col("mh")).alias("h"), (total * F.col("mm")).alias("m"), (F.col("mh") / F.col("mm")).alias("hr")
    )


def hamming(edge: DataFrame, sensitive: str, strategy: str = "sparse", **options: int) -> DataFrame:
    ways = {"auto": hamming_auto, "sparse": hamming_sparse, "blocks": hamming_blocks, "dense": hamming_dense, "contingency": hamming_contingency, "user_sample": hamming_user_sample, "pair_sample": hamming_pair_sample}
    return ways[strategy](edge, sensitive, **options)


__all__ = ["MODULUS", "common_users", "hamming", "jaccard_pairs"]
