"""Operator 1, a hashed maximum-entropy language model.

A text is a sequence of words and one end token.  The `VOCAB` most frequent tokens of the training
texts are dealt, in order of frequency, to classes of equal numbers; one class more stands for all
other tokens, which are dealt to as many leaves by their hash.  P(token | history) = P(class | history)
* P(token or leaf | class, history), both factors a softmax over sums of weight rows; the rows are found
by hashing the features of the history: none (bias), the last word, the last two, and skips over one and
over two words.  Tokens of a leaf share its probability in proportion to their smoothed counts, so the
whole is a distribution over all tokens and one unseen in each leaf.

Counts come from Spark: hashes and counts of tokens, summed over the training texts.  Training goes
once through every training text: each task starts from the same weights, takes AdaGrad steps on
mini-batches, and returns its weight changes with the number of positions behind each row; Spark
streams them together by block of rows and averages them by these numbers, rows with few positions
drawn towards no change.  The model starts at the smoothed shares of classes and tokens; a first pass
over a small share of the texts warms up the common start.  Model size is fixed by parameters.

Scoring works in numpy batches on whole texts.  Counts of frequent tokens travel with the model
(`HOT` tokens); all rarer tokens meet their counts in a join by token hash, where no key is hot.

Defined results: null text is the empty text (one end token); a null id is kept and hashed as the
empty text; repeated rows are scored once each; an empty table gives no row; without training texts
every token is unseen.  Other columns do not matter.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from leakscope.llm.base import U64, Part, bounded_batches, find_words, free, merged_by_tree, mix, release, stash, table, text_parts

CLASSES, LEAF_BITS = 32, 6  # of which one class is open
MEMBERS = 1 << LEAF_BITS
VOCAB = (CLASSES - 1) * MEMBERS
HOT = 1 << 16
CLASS_ROWS, WORD_ROWS = 1 << 14, 1 << 15
CLASS_FEATURES, WORD_FEATURES = 5, 3
END = U64(0x5BD1E995A5A5A5A5)
RATE = 0.25
FIRST = 1.0  # what the sums of squares start from: the first steps of a row stay small
PRIOR = 5.0  # positions without change that stand beside those behind a row


class Counts(NamedTuple):
    """Hashes (sorted) of the most frequent tokens, their counts and ranks; totals over all training tokens."""

    hashes: np.ndarray
    counts: np.ndarray
    ranks: np.ndarray
    tokens: int
    types: int
    leaf_tokens: np.ndarray  # of all training tokens, by leaf
    leaf_types: np.ndarray

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(whether it is among these, its place)."""
        if not len(self.hashes):
            return np.zeros(len(h), bool), np.zeros(len(h), np.int64)
        at = np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
        return self.hashes[at] == h, at

    def open_leaves(self) -> tuple[np.ndarray, np.ndarray]:
        """(tokens, types) of the open class by leaf."""
        inside = self.ranks < VOCAB
        leaf = leaf_of(self.hashes[inside])
        return self.leaf_tokens - np.bincount(leaf, self.counts[inside], MEMBERS), self.leaf_types - np.bincount(leaf, minlength=MEMBERS)


def leaf_of(h: np.ndarray) -> np.ndarray:
    """The leaf of the open class that a token belongs to: the first bits of its hash."""
    return (h >> U64(64 - LEAF_BITS)).astype(np.int64)


def held_out(key: Column) -> Column:
    return F.pmod(F.crc32(F.coalesce(key.cast("string"), F.lit(""))), F.lit(5)) == 1


def tokens_of(part: Part) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, first): the words of each row and its end token."""
    w = find_words(part)
    n = len(w.counts)
    first = w.first + np.arange(n + 1)
    out = np.empty(first[-1], U64)
    out[np.arange(len(w.hashes)) + w.owner] = w.hashes
    out[first[1:] - 1] = END
    return out, first


def count_tokens(df: DataFrame, text: str) -> DataFrame:
    """(h, n): the tokens of all rows, pre-aggregated in each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            for part in text_parts(batch.column(0)):
                held.append(tokens_of(part)[0])
                size += len(held[-1])
                if size > 6_000_000:
                    yield from flush(held)
                    held, size = [], 0
        if held:
            yield from flush(held)

    def flush(held: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        h, n = np.unique(np.concatenate(held), return_counts=True)
        for i in range(0, len(h), 1 << 17):
            yield pa.RecordBatch.from_arrays([pa.array(h[i : i + (1 << 17)].view(np.int64)), pa.array(n[i : i + (1 << 17)])], names=["h", "n"])

    return df.select(text).mapInArrow(run, "h long, n long").groupBy("h").agg(F.sum("n").alias("n"))


def frequent(counts: DataFrame, most: int = HOT) -> Counts:
    """At most `most` rows come to the driver."""
    tokens, types = np.zeros(MEMBERS, np.int64), np.zeros(MEMBERS, np.int64)
    for r in counts.groupBy(F.shiftrightunsigned("h", 64 - LEAF_BITS).alias("leaf")).agg(F.sum("n").alias("n"), F.count("*").alias("v")).collect():
        tokens[r["leaf"]], types[r["leaf"]] = r["n"], r["v"]
    top = counts.orderBy(F.desc("n"), "h").limit(most).toArrow()
    h = top.column("h").to_numpy().view(U64)
    n = top.column("n").to_numpy()
    rank = np.lexsort((h, -n)).argsort()
    order = np.argsort(h)
    return Counts(h[order], n[order], rank[order].astype(np.int64), int(tokens.sum()), int(types.sum()), tokens, types)


class Model(NamedTuple):
    by_class: np.ndarray  # CLASS_ROWS x CLASSES
    by_word: np.ndarray  # WORD_ROWS x MEMBERS


def fresh(counts: Counts) -> Model:
    """The model without history: biases are the logarithms of smoothed shares, all other rows are 0."""
    out = Model(np.zeros((CLASS_ROWS, CLASSES), np.float32), np.zeros((WORD_ROWS, MEMBERS), np.float32))
    word = np.full((CLASSES, MEMBERS), 0.5)
    inside = counts.ranks < VOCAB
    word[np.divmod(counts.ranks[inside], MEMBERS)] += counts.counts[inside]
    word[-1] += counts.open_leaves()[0]
    by_class = word.sum(axis=1)
    out.by_class[0] = np.log(by_class / by_class.sum())
    out.by_word[:CLASSES] = np.log(word / by_class[:, None])
    return out


class Positions(NamedTuple):
    """What the model needs of each token: rows of its history's features, its class and its place there."""

    class_rows: np.ndarray  # n x CLASS_FEATURES
    word_rows: np.ndarray  # n x WORD_FEATURES
    cls: np.ndarray
    member: np.ndarray  # in the open class its leaf


def positions(h: np.ndarray, first: np.ndarray, counts: Counts) -> Positions:
    n = len(h)
    into = np.arange(n) - np.repeat(first[:-1], np.diff(first))
    back = []
    for k in (1, 2, 3):
        b = np.zeros(n, U64)
        b[k:] = h[:-k] if k < n else 0
        b[into < k] = U64(k)
        back.append(b)
    one, two, three = back
    names = [one, mix(one + U64(11)) ^ two, two + U64(0x51ED270B), three + U64(0x2545F491)]
    there, at = counts.find(h)
    rank = np.where(there, counts.ranks[at] if len(counts.ranks) else 0, VOCAB)
    cls = np.where(rank < VOCAB, rank // MEMBERS, CLASSES - 1).astype(np.int64)
    class_rows = np.empty((n, CLASS_FEATURES), np.int32)
    class_rows[:, 0] = 0
    for j, x in enumerate(names):
        class_rows[:, j + 1] = (mix(x) >> U64(64 - 14)).astype(np.int32)
    salt = (cls.astype(U64) + U64(1)) * U64(0x9E3779B97F4A7C15)
    word_rows = np.empty((n, WORD_FEATURES), np.int32)
    word_rows[:, 0] = cls
    for j, x in enumerate((names[0], names[2])):
        word_rows[:, j + 1] = (mix(x ^ salt) >> U64(64 - 15)).astype(np.int32)
    return Positions(class_rows, word_rows, cls, np.where(rank < VOCAB, rank % MEMBERS, leaf_of(h)).astype(np.int64))


def _softmax(table_: np.ndarray, rows: np.ndarray) -> np.ndarray:
    z = table_.take(rows[:, 0], axis=0)
    for j in range(1, rows.shape[1]):
        z += table_.take(rows[:, j], axis=0)
    np.minimum(z, 60, out=z)  # far beyond what training reaches; keeps exp finite without a maximum
    np.exp(z, out=z)
    z *= np.reciprocal(z.sum(axis=1, keepdims=True))
    return z


def _row_sums(column: np.ndarray, g: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(rows, how often each, sums of g for each); most rows of a batch come once and need no sum."""
    order = np.argsort(column, kind="stable")  # by radix
    r = column[order]
    first = np.flatnonzero(np.concatenate([[True], r[1:] != r[:-1]]))
    n = np.diff(np.append(first, len(r)))
    if len(first) == 1:
        return r[first], n, g.sum(axis=0, keepdims=True)
    total = g.take(order[first], axis=0)
    many = np.flatnonzero(n > 1)
    if len(many):
        size = n[many] - 1
        ends = np.cumsum(size)
        rest = order[np.repeat(first[many] + 1 - (ends - size), size) + np.arange(ends[-1])]
        total[many] += np.add.reduceat(g.take(rest, axis=0), ends - size, axis=0)
    return r[first], n, total


def _step(table_: np.ndarray, squares: np.ndarray, seen: np.ndarray, rows: np.ndarray, answer: np.ndarray, rate: float) -> None:
    """One AdaGrad step (one squared-gradient sum a row) on a mini-batch."""
    g = _softmax(table_, rows)
    g[np.arange(len(answer)), answer] -= 1
    for j in range(rows.shape[1]):
        at, n, total = _row_sums(rows[:, j].astype(np.uint16), g)
        seen[at] += n
        squares[at] += np.einsum("ij,ij->i", total, total) / total.shape[1]
        table_[at] -= total * (rate / np.sqrt(squares[at] + FIRST))[:, None]


BLOCK = 512  # rows of weights that travel together
BATCH = 8192


def packed(block: int, used: np.ndarray, weight: np.ndarray, change: np.ndarray) -> pa.RecordBatch:
    """The changes of a block's used rows and the positions behind each, as one row."""
    raw = zstandard.ZstdCompressor(level=1).compress(used.astype(np.uint16).tobytes() + weight.astype(np.int64).tobytes() + change.astype(np.float16).tobytes())
    return pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([len(used)], pa.int32()), pa.array([raw], pa.binary())], names=["block", "n", "change"])


def unpacked(block: int, n: int, raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    width = CLASSES if block < 10_000 else MEMBERS
    raw = zstandard.ZstdDecompressor().decompress(raw)
    weight = np.frombuffer(raw, np.int64, n, 2 * n).astype(np.float64)
    return np.frombuffer(raw, np.uint16, n).astype(np.int64), weight, np.frombuffer(raw, np.float16, n * width, 10 * n).reshape(n, width).astype(np.float64)


def train(df: DataFrame, text: str, counts: Counts, start: Model, rate: float = RATE) -> Model:
    """One pass of local gradient steps over every row of `df`, averaged."""
    spark = df.sparkSession
    held = spark.sparkContext.broadcast((counts, start))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, begin = held.value
        model = Model(begin.by_class.copy(), begin.by_word.copy())
        squares = [np.zeros(len(m), np.float32) for m in model]
        seen = [np.zeros(len(m), np.int64) for m in model]
        any_ = False
        for batch in batches:
            for part in text_parts(batch.column(0)):
                any_ = True
                p = positions(*tokens_of(part), known)
                for i in range(0, len(p.cls), BATCH):
                    _step(model.by_class, squares[0], seen[0], p.class_rows[i : i + BATCH], p.cls[i : i + BATCH], rate)
                for i in range(0, len(p.cls), BATCH):
                    _step(model.by_word, squares[1], seen[1], p.word_rows[i : i + BATCH], p.member[i : i + BATCH], rate)
        if not any_:
            return
        for which in (0, 1):
            for b in range(0, len(model[which]), BLOCK):
                n = seen[which][b : b + BLOCK]
                used = np.flatnonzero(n)
                if len(used):
                    yield packed(which * 10_000 + b // BLOCK, used, n[used], model[which][b + used] - begin[which][b + used])

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for batch in batches:
            for block, n, raw in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                used, weight, change = unpacked(block, n, raw)
                if block not in total:
                    total[block] = np.zeros((BLOCK, change.shape[1])), np.zeros(BLOCK)
                total[block][0][used] += change * weight[:, None]
                total[block][1][used] += weight
        for block, (change, weight) in total.items():
            used = np.flatnonzero(weight)
            yield packed(block, used, weight[used].astype(np.int64), change[used] / weight[used, None])

    kind = "block int, n int, change binary"
    changes = df.select(text).mapInArrow(run, kind)
    out = Model(start.by_class.copy(), start.by_word.copy())
    for r in merged_by_tree(changes, "block", 32, merge, kind).collect():
        which, b = divmod(r["block"], 10_000)
        used, weight, mean = unpacked(r["block"], r["n"], bytes(r["change"]))
        shrunk = mean * (weight / (weight + PRIOR))[:, None]
        out[which][b * BLOCK + used] += shrunk.astype(np.float32)
    return out


def model_logs(p: Positions, model: Model) -> np.ndarray:
    """log10 of class probability, times that of the token in its class, in the open class that of its leaf."""
    out = np.empty(len(p.cls))
    for i in range(0, len(p.cls), BATCH):
        z = _softmax(model.by_class, p.class_rows[i : i + BATCH])
        out[i : i + BATCH] = np.log10(np.maximum(z[np.arange(len(z)), p.cls[i : i + BATCH]], 1e-30))
        z = _softmax(model.by_word, p.word_rows[i : i + BATCH])
        out[i : i + BATCH] += np.log10(np.maximum(z[np.arange(len(z)), p.member[i : i + BATCH]], 1e-30))
    return out


def score(df: DataFrame, key: str, text: str, counts: DataFrame, top: Counts, model: Model) -> DataFrame:
    """(key, n_tokens, n_known, base_score, score) of every row."""
    spark = df.sparkSession
    held = spark.sparkContext.broadcast((top, model))
    kind = df.schema[key].dataType.simpleString()
    names = ["h", "_key", "_row", "k", "own"]
    own_type = pa.struct([("n", pa.int64()), ("known", pa.int64()), ("base", pa.float64()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, weights = held.value
        open_tokens, open_types = known.open_leaves()
        open_base = np.log10(open_tokens + 0.5 * (open_types + 1))
        for batch in batches:
            keys, rows = batch.column(0), batch.column(1).to_numpy()
            for part in text_parts(batch.column(2)):
                h, first = tokens_of(part)
                n = len(first) - 1
                owner = np.repeat(np.arange(n), np.diff(first))
                p = positions(h, first, known)
                there, at = known.find(h)
                logs = model_logs(p, weights)
                c = np.where(there, known.counts[at] if len(known.counts) else 0, 0)
                base = np.where(there, np.log10(c + 0.5), 0.0)
                opened = p.cls == CLASSES - 1
                total = lambda x: np.bincount(owner, x, n)
                own = [np.diff(first), total(there.astype(float)).astype(np.int64), total(base), total(logs + np.where(opened, base - open_base[p.member], 0.0))]
                rare = np.flatnonzero(~there)
                mixed = h[rare] ^ mix(owner[rare].astype(U64))
                _, once, times = np.unique(mixed, return_index=True, return_counts=True)
                rare = rare[once]
                who = np.concatenate([np.arange(n), owner[rare]]) + part.first
                mine = pa.StructArray.from_arrays([pa.array(x, t.type) for x, t in zip(own, own_type, strict=True)], fields=list(own_type))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.concatenate([mix(np.arange(n, dtype=U64) + rows[part.first : part.first + n].view(U64)), h[rare]]).view(np.int64)),
                        keys.take(pa.array(who)), pa.array(rows[who]), pa.array(np.concatenate([np.ones(n, np.int32), times.astype(np.int32)])),
                        pa.concat_arrays([mine, pa.nulls(len(rare), own_type)]),
                    ], names=names,
                )

    slim = df.select(F.col(key).alias("_key"), F.xxhash64(F.coalesce(F.col(key).cast("string"), F.lit("\0")), F.col(text)).alias("_row"), F.col(text).alias("_text"))
    postings = slim.mapInArrow(run, f"h long, _key {kind}, _row long, k int, own struct<n: long, known: long, base: double, score: double>")
    met = postings.join(counts.select("h", "n"), "h", "left")
    rare = F.when(F.col("own").isNull(), F.col("k") * F.log10(F.coalesce("n", F.lit(0)) + 0.5))
    sums = met.groupBy("_row", "_key").agg(
        F.count("own").alias("copies"),
        *[F.sum(f"own.{c}").alias(f"s_{c}") for c in ("n", "known", "base", "score")],
        F.sum(rare).alias("s_rare"),
        F.sum(F.when(F.col("own").isNull() & F.col("n").isNotNull(), F.col("k"))).alias("s_more"),
    )
    each = lambda c: F.coalesce(F.col(c), F.lit(0)) / F.col("copies")
    base_all = F.lit(float(np.log10(top.tokens + 0.5 * (top.types + 1))))
    return sums.select(
        F.col("_key").alias(key), each("s_n").cast("long").alias("n_tokens"), (each("s_known") + each("s_more")).cast("long").alias("n_known"),
        (each("s_base") + each("s_rare") - base_all * each("s_n")).alias("base_score"),
        (each("s_score") + each("s_rare")).alias("score"),
        F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("_copy"),
    ).drop("_copy")


WARM = 0.02


def language_model(df: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """`key`, held_out, n_tokens, n_known, train_tokens, base_score and score of every row."""
    spark = df.sparkSession
    bounded_batches(spark)
    slim = df.select(F.col(key).alias("_id"), F.coalesce(text, F.lit("")).alias("_body"))
    learn = slim.where(~held_out(F.col("_id")))
    counts = stash(count_tokens(learn, "_body"), "counts")
    release(spark)
    top = frequent(counts)
    warm = learn.where(F.pmod(F.xxhash64(F.coalesce(F.col("_id").cast("string"), F.lit(""))), F.lit(int(1 / WARM))) == 0)
    model = train(warm, "_body", top, fresh(top))
    model = train(learn, "_body", top, model)
    out = score(slim, "_id", "_body", counts, top, model)
    out = out.withColumns({"held_out": held_out(F.col("_id")), "train_tokens": F.lit(top.tokens).cast("long")})
    added = ("held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")
    return out.select(F.col("_id").alias(key), *[F.col(c).alias(free(c, [key])) for c in added])


def op1_hashed_maxent_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_model(table(spark, sf_dir, "documents").select("doc_id", "text"))
