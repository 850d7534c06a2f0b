"""Masking of known links, and measures of how well they are inferred."""

from __future__ import annotations

from collections.abc import Iterator
from time import perf_counter
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from leakscope.functions.portable import MODULUS, portable_hash
from leakscope.sources.tables import materialise


def mask(edge: DataFrame, sensitive: str, fraction: float = 0.1, seed: int = 42, guard: str | None = "degree", need_other: bool = True) -> tuple[DataFrame, DataFrame]:
    """(edge without the masked links, MASK(user_id, value_id)).

    Eligible are publishers of the sensitive graph (with another attribute too, if `need_other`).
    With the degree guard a user who is a value's only liker is not eligible, and of each value's
    likers one, the last in hash order, is never masked, so no value disappears.
    """
    s = edge.where(F.col("graph_id") == sensitive).select("user_id", "value_id")
    eligible = s.select("user_id").distinct()
    if need_other:
        eligible = eligible.join(edge.where(F.col("graph_id") != sensitive).select("user_id").distinct(), "user_id", "left_semi")
    order = portable_hash(F.col("user_id"), seed)
    if guard == "degree":
        last = s.withColumn("_h", order).groupBy("value_id").agg(F.max(F.struct("_h", "user_id")).alias("k")).select(F.col("k.user_id").alias("user_id")).distinct()
        eligible = eligible.join(last, "user_id", "left_anti")
    chosen = eligible.where(order < int(fraction * MODULUS))
    masked = s.join(chosen, "user_id", "left_semi")
    own = edge.where(F.col("graph_id") == sensitive).join(masked, ["user_id", "value_id"], "left_anti").select(*edge.columns)
    return edge.where(~F.col("graph_id").eqNullSafe(sensitive)).unionByName(own), masked


def mask_stats(masked: DataFrame) -> DataFrame:
    return masked.agg(F.countDistinct("user_id").alias("n_targets"), F.count("*").alias("n_links"))


def auc(scores: DataFrame, by: str | None = None) -> DataFrame:
    """Area under the ROC curve of (score, label) by middle ranks; one row, or one for each group
    that has both labels."""
    keys = [by] if by else []
    return auc_of_counts(scores.groupBy(*keys, "score").agg(F.count("*").alias("n"), F.sum("label").alias("pos")), keys)


def auc_of_counts(at: DataFrame, keys: list[str]) -> DataFrame:
    """The same from (keys, score, n, pos): how many rows have a score, and how many of them are positive."""
    w = Window.partitionBy(*keys).orderBy("score").rowsBetween(Window.unboundedPreceding, -1)
    mid = at.withColumn("rank", F.coalesce(F.sum("n").over(w), F.lit(0)) + (F.col("n") + 1) / 2)
    got = mid.groupBy(*keys).agg(F.sum(F.col("rank") * F.col("pos")).alias("r"), F.sum("pos").alias("p"), F.sum("n").alias("t"))
    p, q = F.col("p"), F.col("t") - F.col("p")
    return got.where((F.col("p") > 0) & (F.col("t") > F.col("p"))).select(*keys, ((F.col("r") - p * (p + 1) / 2) / (p * q)).alias("auc"))


def labelled(ranked: DataFrame, truth: DataFrame, published: DataFrame | None = None, score: str = "cos") -> DataFrame:
    """(target, score, label): a target's true hidden values against all others it doesn't publish."""
    rows = ranked.join(truth.select("target", "value_id").distinct().withColumn("label", F.lit(1)), ["target", "value_id"], "left")
    if published is not None:
        rows = rows.join(published.select("target", "value_id").distinct().withColumn("pub", F.lit(1)), ["target", "value_id"], "left").where("pub is null or label = 1")
    return rows.select("target", "value_id", F.coalesce(score, F.lit(-1.0)).alias("score"), F.coalesce("label", F.lit(0)).alias("label"))


def mean_auc(rows: DataFrame) -> DataFrame:
    return auc(rows, "target").agg(F.avg("auc").alias("mean_auc"), F.count("*").alias("n_targets"))


#: Targets and sensitive values of one block of `shared_counts`, and cells of a matrix held at a time.
TARGETS, VALUES, CELLS = 4096, 512, 1 << 22


def shared_counts(mine: DataFrame, met: DataFrame, n_targets: int, n_values: int) -> DataFrame:
    """(graph_id, target, value_id, k): for each target and sensitive value the sum, over the target's values
    of a graph, of the users who hold both.

    mine: (target, graph_id, _w); met: (graph_id, _w, value_id, _c), how many users hold _w and the sensitive
    value.  The sum is a product of two sparse matrices, taken graph by graph in blocks of targets and
    values, so no row is made for a target and a user.
    """
    nt, nv = -(-max(1, n_targets) // TARGETS), -(-max(1, n_values) // VALUES)
    block = lambda c, n: F.pmod(F.xxhash64(c), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    a = mine.withColumn("_t", block("target", nt)).withColumn("_v", every(nv))
    b = met.withColumn("_v", block("value_id", nv)).withColumn("_t", every(nt))
    kind = {**dict(mine.dtypes), "value_id": dict(met.dtypes)["value_id"]}
    keys = ["graph_id", "_t", "_v"]

    def multiply(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        cut, n = left.num_rows, right.num_rows
        empty = pa.table({"graph_id": pa.nulls(0, key[0].type), "target": left["target"].slice(0, 0), "value_id": right["value_id"].slice(0, 0), "k": pa.array([], pa.int64())})
        if not cut or not n:
            return empty
        words = pa.concat_arrays([*left["_w"].chunks, *right["_w"].chunks]).dictionary_encode().indices.to_numpy()
        targets, values = left["target"].combine_chunks().dictionary_encode(), right["value_id"].combine_chunks().dictionary_encode()
        t, v, c = targets.indices.to_numpy(), values.indices.to_numpy(), right["_c"].to_numpy()
        order_a, order_b = np.lexsort((t, words[:cut])), np.argsort(words[cut:], kind="stable")
        wa, wb = words[:cut][order_a], words[cut:][order_b]
        width = len(values.dictionary)
        total = np.zeros((len(targets.dictionary), width), np.int64)
        both = np.intersect1d(wa, wb)
        for lo in range(0, len(both), step := max(1, CELLS // width)):
            some = both[lo : lo + step]
            at_a = slice(*np.searchsorted(wa, [some[0], some[-1] + 1]))
            at_b = slice(*np.searchsorted(wb, [some[0], some[-1] + 1]))
            ib = np.searchsorted(some, wb[at_b])
            ok = some[np.minimum(ib, len(some) - 1)] == wb[at_b]
            matrix = np.zeros((len(some), width), np.int64)
            matrix[ib[ok], v[order_b][at_b][ok]] = c[order_b][at_b][ok]
            ia = np.searchsorted(some, wa[at_a])
            ok = some[np.minimum(ia, len(some) - 1)] == wa[at_a]
            rows, who = ia[ok], t[order_a][at_a][ok]
            by = np.argsort(who, kind="stable")
            rows, who = rows[by], who[by]
            for i in range(0, len(rows), few := max(1, CELLS // width)):
                part = who[i : i + few]
                first = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1]]))
                total[part[first]] += np.add.reduceat(matrix[rows[i : i + few]], first, axis=0)
        x, y = total.nonzero()
        if not len(x):
            return empty
        return pa.table({"graph_id": pa.repeat(key[0], len(x)), "target": targets.dictionary.take(pa.array(x)), "value_id": values.dictionary.take(pa.array(y)), "k": pa.array(total[x, y])})

    schema = f"graph_id {kind['graph_id']}, target {kind['target']}, value_id {kind['value_id']}, k long"
    return a.groupBy(*keys).cogroup(b.groupBy(*keys)).applyInArrow(multiply, schema)


def cooccurrence_scores(kept: DataFrame, masked: DataFrame, sensitive: str, sets: DataFrame) -> DataFrame:
    """(policy, target, value_id, score, label): sensitive values that users hold with whom a masked user
    shares values in the graphs of each policy; `sets` is (policy, graph_id).  Values without any such
    user have no row; the score counts the shared values."""
    other = kept.where(F.col("graph_id") != sensitive)
    mine = other.join(masked.select("user_id").distinct(), "user_id", "left_semi").select(F.col("user_id").alias("target"), "graph_id", F.col("value_id").alias("_w"))
    mine = materialise(mine, "mine")
    s = materialise(kept.where(F.col("graph_id") == sensitive).select("user_id", "value_id"), "own")
    asked = mine.select("graph_id", F.col("_w").alias("value_id")).distinct()
    held = other.join(s.select("user_id").distinct(), "user_id", "left_semi").join(asked, ["graph_id", "value_id"], "left_semi").select("user_id", "graph_id", F.col("value_id").alias("_w"))
    met = held.join(s, "user_id").groupBy("graph_id", "_w", "value_id").agg(F.count("*").alias("_c"))
    k = shared_counts(mine, met, mine.select("target").distinct().count(), s.select("value_id").distinct().count())
    itself = mine.join(s.select(F.col("user_id").alias("target"), "value_id"), "target").groupBy("graph_id", "target", "value_id").agg((-F.count("*")).alias("k"))
    scored = k.unionByName(itself).join(sets.distinct(), "graph_id").groupBy("policy", "target", "value_id").agg(F.sum("k").alias("score")).where("score > 0")
    truth = masked.select(F.col("user_id").alias("target"), "value_id", F.lit(1).alias("label"))
    return scored.join(truth, ["target", "value_id"], "left").select("policy", "target", "value_id", "score", F.coalesce("label", F.lit(0)).alias("label"))


def policy_auc(kept: DataFrame, masked: DataFrame, sensitive: str, sets: DataFrame) -> DataFrame:
    """(policy, n_graphs, n_targets, n_links, auc): the mean AUC over masked users when values are scored
    by co-occurrence in each policy's graphs.  Values without a score count as ties at 0, without rows."""
    sets = materialise(sets, "sets")
    scored = cooccurrence_scores(kept, masked, sensitive, sets)
    values = kept.where(F.col("graph_id") == sensitive).agg(F.countDistinct("value_id").alias("n_values"))
    truth = masked.groupBy(F.col("user_id").alias("target")).agg(F.count("*").alias("n_true"))
    policies = sets.groupBy("policy").agg(F.countDistinct("graph_id").alias("n_graphs"))
    at = scored.groupBy("policy", "target", "score").agg(F.count("*").alias("n"), F.sum("label").alias("pos"))
    at = materialise(at, "at")
    seen = at.groupBy("policy", "target").agg(F.sum("n").alias("n"), F.sum("pos").alias("pos"))
    every = truth.join(policies.select("policy"))  # the masked users, a stated query set, for each policy
    rest = every.join(seen, ["policy", "target"], "left").join(F.broadcast(values))  # one row
    rest = rest.select("policy", "target", F.lit(0).cast("long").alias("score"), (F.col("n_values") - F.coalesce("n", F.lit(0))).alias("n"), (F.col("n_true") - F.coalesce("pos", F.lit(0))).alias("pos"))
    by_target = auc_of_counts(at.unionByName(rest.where("n > 0")), ["policy", "target"])
    mean = by_target.groupBy("policy").agg(F.avg("auc").alias("auc"))
    return policies.join(mean, "policy", "left").join(F.broadcast(mask_stats(masked))).select("policy", "n_graphs", "n_targets", "n_links", "auc")  # one row


def hit_at_k(ranked: DataFrame, truth: DataFrame, k: int = 5) -> DataFrame:
    """Share of targets with a true value among the first k, mean reciprocal rank of the best, precision at k."""
    hits = ranked.join(truth, ["target", "value_id"], "left_semi")
    best = truth.select("target").distinct().join(hits.groupBy("target").agg(F.min("rank").alias("best"), F.count_if(F.col("rank") <= k).alias("c")), "target", "left")
    return best.agg(
        F.avg(F.when(F.col("best") <= k, 1.0).otherwise(0.0)).alias("hit"), F.avg(F.coalesce(1 / F.col("best"), F.lit(0.0))).alias("mrr"), F.avg(F.coalesce("c", F.lit(0)) / k).alias("precision")
    )


def auc_by_published(rows: DataFrame, edge: DataFrame, selected: DataFrame) -> DataFrame:
    """Pooled AUC by how many selected graphs a target publishes in."""
    n = edge.join(selected.select("graph_id").distinct(), "graph_id", "left_semi").groupBy(F.col("user_id").alias("target")).agg(F.countDistinct("graph_id").alias("n_published"))
    return auc(rows.join(n, "target", "left").withColumn("n_published", F.coalesce("n_published", F.lit(0))), "n_published")


def corpus_stats(walks: DataFrame) -> DataFrame:
    w = walks.select(F.explode("words").alias("w"))
    return w.agg(F.count("*").alias("n_words"), F.sum(F.octet_length("w") + 1).alias("n_bytes"), F.countDistinct("w").alias("n_vocabulary"))


def hr_error(exact: DataFrame, estimate: DataFrame) -> DataFrame:
    both = exact.select("graph_id", F.col("hr").alias("a")).join(estimate.select("graph_id", F.col("hr").alias("b")), "graph_id")
    return both.select("graph_id", F.abs(F.col("a") - F.col("b")).alias("error"))


class PhaseTimer:
    """Wall seconds by phase; a phase ends with an action on what it made."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    @contextmanager
    def phase(self, name: str) -> Iterator[None]:
        began = perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + perf_counter() - began
