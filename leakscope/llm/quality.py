"""Operator 9, quality rules with n-gram perplexity.

Every language has a character model of its own.  Characters become symbols of 12 bits (letters
folded, digits alike), and an n-gram of four symbols is a code of 48 bits.  Spark counts the codes of
all texts by language, and in how many ways each shorter one is continued; modified Kneser-Ney
smoothing (three discounts per order, continuation counts below the top) turns the counts into
interpolated probabilities.  The models of all languages are stored in sorted arrays of hashes, one
for the n-grams and one for the contexts of each order, and are looked up by binary search.  A hash
of (language, n-gram) has `CELL_BITS` bits, which bounds what is collected and broadcast at 2^22
entries an order however large the corpus is; n-grams that meet in a hash share their counts.

A document's measure is the base-10 logarithm of its perplexity per word that has a letter or digit,
so that signs strewn between words, which a model soon knows, add to it.  For each language a lower
and an upper band around the median of distinct texts reject documents; the half-width is a
multiple of the quartile distance and has a floor, so that a language whose texts are mostly copies
does not get an empty band.

Defined results: null and empty texts have no word and fail the base rule; a text
without a letter or digit has no measure and is not kept; a null language forms a
language of its own; repeated rows get equal verdicts; an empty table gives no row; other columns
pass through, and an added column whose name is taken gets the prefix `q_`.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from leakscope.llm.base import IS_SPACE, U64, Part, bounded_batches, find_words, free, mix, stash, sum_by_owner, table, text_parts, windows, word_bounds

ORDER, BITS = 4, 12
SYMBOLS = 1 << BITS
CELL_BITS = 22
SPACE, DIGIT = 0x20, 0x30


def _ascii_symbols() -> np.ndarray:
    lut = np.arange(256, dtype=np.uint64)
    lut[IS_SPACE] = SPACE
    lut[65:91] += 32
    lut[48:58] = DIGIT
    return lut


SYMBOL = _ascii_symbols()


def symbols_of(part: Part) -> tuple[np.ndarray, np.ndarray]:
    """(symbol of every character, first): A-Z fold, digits are alike, white space is alike, and every
    other character has its own symbol, above ASCII by a hash of its bytes."""
    data = part.data
    at = np.flatnonzero((data & 0xC0) != 0x80)
    out = SYMBOL[data[at]]
    high = np.flatnonzero(data[at] >= 0x80)
    if len(high):
        begin = at[high]
        lead = data[begin]
        size = 2 + (lead >= 0xE0).astype(np.int8) + (lead >= 0xF0)
        number = lead.astype(U64)
        for k in (1, 2, 3):
            number = (number << U64(8)) | np.where(size > k, data[np.minimum(begin + k, len(data) - 1)], 0).astype(U64)
        out[high] = U64(128) + mix(number) % U64(SYMBOLS - 128)
    return out, np.searchsorted(at, part.offsets)


def codes_of(part: Part) -> tuple[np.ndarray, np.ndarray]:
    """(code of every character, first): its symbol after those of the three characters before it in its row."""
    s, first = symbols_of(part)
    n = len(s)
    into = np.arange(n) - np.repeat(first[:-1], np.diff(first))
    code = s.copy()
    for back in range(1, ORDER):
        before = np.full(n, SPACE, U64)
        before[back:] = s[:-back] if back < n else SPACE
        before[into < back] = SPACE
        code |= before << U64(BITS * back)
    return code, first


def suffix(code: np.ndarray, order: int) -> np.ndarray:
    """The last `order` symbols of a code."""
    return code & U64((1 << (BITS * order)) - 1)


def count_codes(df: DataFrame, seed: str = "seed", text: str = "text") -> DataFrame:
    """(seed, code, n) over all texts of each language (`seed`): counted in each task as sorted runs,
    summed up by Spark."""
    tag_shift = U64(BITS * ORDER)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seeds: dict[int, int] = {}
        codes, counts = np.zeros(0, U64), np.zeros(0, np.int64)
        held: list[np.ndarray] = []
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            names = np.array(list(seeds), np.int64)
            for i in range(0, len(codes), 1 << 16):
                c = codes[i : i + (1 << 16)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(names[(c >> tag_shift).astype(np.int64)]), pa.array(suffix(c, ORDER).view(np.int64)), pa.array(counts[i : i + (1 << 16)])], names=["seed", "code", "n"]
                )

        for batch in batches:
            who = batch.column(0).to_numpy()
            for part in text_parts(batch.column(1)):
                code, first = codes_of(part)
                tags = np.array([seeds.setdefault(x, len(seeds)) for x in who[part.first : part.first + len(first) - 1].tolist()], U64)
                held.append(code | np.repeat(tags << tag_shift, np.diff(first)))
                size += len(code)
                if size > 1 << 21 or len(seeds) > 40_000:
                    codes, counts = _merged(codes, counts, held)
                    held, size = [], 0
                if len(seeds) > 40_000 or len(codes) > 1 << 22:  # the tags of a run fit their bits
                    yield from flush()
                    seeds.clear()
                    codes, counts = np.zeros(0, U64), np.zeros(0, np.int64)
        codes, counts = _merged(codes, counts, held)
        yield from flush()

    found = df.select(seed, text).mapInArrow(count, "seed long, code long, n long")
    return found.groupBy("seed", "code").agg(F.sum("n").alias("n"))


def _merged(codes: np.ndarray, counts: np.ndarray, held: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    if not held:
        return codes, counts
    more, n = np.unique(np.concatenate(held), return_counts=True)
    every = np.concatenate([codes, more])
    order = np.argsort(every, kind="stable")
    every = every[order]
    first = np.flatnonzero(np.concatenate([[True], every[1:] != every[:-1]]))
    return every[first], np.add.reduceat(np.concatenate([counts, n])[order], first) if len(first) else counts


class Sorted(NamedTuple):
    """Sorted hashes and the logarithm that belongs to each."""

    cells: np.ndarray
    logs: np.ndarray

    def find(self, cells: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(whether a cell is there, its logarithm)."""
        if not len(self.cells):
            return np.zeros(len(cells), bool), np.zeros(len(cells), np.float32)
        at = np.minimum(np.searchsorted(self.cells, cells), len(self.cells) - 1)
        return self.cells[at] == cells, self.logs[at]


class KneserNey(NamedTuple):
    """By order, lowest first: n-grams with log10 of their probability, contexts with log10 of what they
    leave to the order below; `bits` is the width of the hashes."""

    grams: tuple[Sorted, ...]
    contexts: tuple[Sorted, ...]
    bits: int


def cell_of(kind: int, seed: np.ndarray, code: np.ndarray, bits: int) -> np.ndarray:
    """The hash of an n-gram (`kind` is its order) or context (16 more) of a language."""
    return mix(mix(code + U64(kind * 0x9E3779B97F4A7C15 % (1 << 64))) ^ seed) >> U64(64 - bits)


def _discounts(counts: np.ndarray) -> tuple[float, float, float]:
    n1, n2, n3, n4 = (float((counts == k).sum()) for k in (1, 2, 3, 4))
    if min(n1, n2, n3) == 0:
        return 0.5, 0.75, 0.9
    y = n1 / (n1 + 2 * n2)
    raw = (1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3)
    return tuple(float(min(max(d, 0.05), k + 0.95)) for k, d in enumerate(raw))  # type: ignore[return-value]


def levels_of(counts: DataFrame) -> DataFrame:
    """(k, seed, code, n) of all orders: counts at the top, below it in how many ways an n-gram is
    continued to the left."""
    level = counts.select(F.lit(ORDER).alias("k"), "seed", "code", "n")
    out = level
    for order in range(ORDER - 1, 0, -1):
        short = F.col("code").bitwiseAND(F.lit((1 << (BITS * order)) - 1)).alias("code")
        level = level.groupBy("seed", short).agg(F.count("*").alias("n")).select(F.lit(order).alias("k"), "seed", "code", "n")
        out = out.unionByName(level)
    return out


def hashed(levels: DataFrame, bits: int) -> DataFrame:
    """(k, cell, context, below, n): at most 2^bits rows an order, whatever the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k, seed, code, n = (batch.column(i).to_numpy() for i in range(4))
            seed, code = seed.view(U64), code.view(U64)
            cells = np.empty((3, len(k)), np.int64)
            for order in np.unique(k).tolist():
                at = k == order
                kinds = ((order, code[at]), (16 + order, code[at] >> U64(BITS)), (order - 1, suffix(code[at], order - 1)))
                for row, (kind, c) in zip(cells, kinds, strict=True):
                    row[at] = cell_of(kind, seed[at], c, bits).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, cells), batch.column(3)], names=["k", "cell", "context", "below", "n"])

    found = levels.mapInArrow(run, "k int, cell long, context long, below long, n long")
    return found.groupBy("k", "cell").agg(F.min("context").alias("context"), F.min("below").alias("below"), F.sum("n").alias("n"))


def fit(counts: DataFrame, bits: int = CELL_BITS) -> KneserNey:
    """The model of every language from (seed, code, n); the driver gets at most 2^bits rows an order."""
    got = hashed(levels_of(counts), bits).toArrow()
    k, cell, context, below, n = (got.column(c).to_numpy() for c in ("k", "cell", "context", "below", "n"))
    kind = np.uint32 if bits <= 32 else np.int64
    grams: list[Sorted] = []
    contexts: list[Sorted] = []
    for order in range(1, ORDER + 1):
        at = np.flatnonzero(k == order)
        at = at[np.argsort(cell[at])]
        c = n[at].astype(np.float64)
        d1, d2, d3 = _discounts(n[at])
        cut = np.where(c == 1, d1, np.where(c == 2, d2, d3))
        ctx, of = np.unique(context[at], return_inverse=True)
        total, freed = np.bincount(of, c, len(ctx)), np.bincount(of, cut, len(ctx))
        left = freed / np.maximum(total, 1e-300)
        if order == 1:
            lower = np.full(len(at), 1 / SYMBOLS)
        else:
            there, logs = grams[-1].find(below[at].astype(kind))
            lower = np.where(there, 10.0 ** logs.astype(np.float64), 1 / SYMBOLS)
        p = (c - cut) / np.maximum(total[of], 1e-300) + left[of] * lower
        grams.append(Sorted(cell[at].astype(kind), np.log10(np.maximum(p, 1e-30)).astype(np.float32)))
        contexts.append(Sorted(ctx.astype(kind), np.log10(np.maximum(left, 1e-30)).astype(np.float32)))
    return KneserNey(tuple(grams), tuple(contexts), bits)


def logs_of(model: KneserNey, seed: np.ndarray, code: np.ndarray) -> np.ndarray:
    """log10 P(symbol | three before) by binary search, from the highest order that knows the n-gram."""
    out = np.zeros(len(code))
    left = np.arange(len(code))
    for order in range(ORDER, 0, -1):
        short = suffix(code[left], order)
        there, logs = model.grams[order - 1].find(cell_of(order, seed[left], short, model.bits).astype(model.grams[0].cells.dtype))
        out[left[there]] += logs[there]
        left, short = left[~there], short[~there]
        if not len(left):
            return out
        seen, freed = model.contexts[order - 1].find(cell_of(16 + order, seed[left], short >> U64(BITS), model.bits).astype(model.grams[0].cells.dtype))
        out[left] += np.where(seen, freed, 0.0)
    out[left] -= np.log10(SYMBOLS)
    return out


MEASURES = "log10_ppl double, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"


IS_LETTER = np.zeros(256, np.int64)
IS_LETTER[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = 1


def lettered_words(part: Part) -> np.ndarray:
    """For each row, its words with a letter or a digit (or any character above ASCII)."""
    starts, ends, first = word_bounds(part)
    upto = np.concatenate([[0], np.cumsum(IS_LETTER[part.data])])
    return sum_by_owner((upto[ends] > upto[starts]).astype(np.int64), first)


def measure_batch(column: pa.Array, seeds: np.ndarray, model: KneserNey, rules: bool) -> list[np.ndarray]:
    """The measures of a column of texts, in the order of MEASURES; `seeds` name their languages."""
    n = len(column)
    out = [np.full(n, np.nan), *[np.zeros(n, np.int64) for _ in range(5)]]
    for part in text_parts(column):
        rows = slice(part.first, part.first + len(part.offsets) - 1)
        if len(part.data):
            code, first = codes_of(part)
            size = np.diff(first)
            total = sum_by_owner(logs_of(model, np.repeat(seeds[rows], size), code), first)
            words = lettered_words(part)
            out[0][rows] = np.where(words > 0, -total / np.maximum(words, 1), np.nan)
        if not rules or not len(part.data):
            continue
        data = part.data
        w = find_words(part, fold=False)
        out[1][rows] = w.counts
        out[2][rows] = sum_by_owner((~IS_SPACE[data] & ((data & 0xC0) != 0x80)).astype(np.int64), part.offsets)
        out[3][rows] = sum_by_owner(IS_SYMBOL[data].astype(np.int64), part.offsets)
        out[5][rows] = repeated_words(w)
        raw = data.tobytes()
        for i, (a, b) in enumerate(zip(part.offsets[:-1], part.offsets[1:], strict=True)):
            lines = [x for x in raw[a:b].split(b"\n") if x and not x.isspace()]
            out[4][part.first + i] = len(lines) - len(set(lines))
    return out


IS_SYMBOL = np.zeros(256, bool)
IS_SYMBOL[list(b"#*$%&|<>")] = True
WINDOW = 8


def repeated_words(w) -> np.ndarray:
    """For each row, words that lie in a window of eight which the row holds twice or more."""
    key, at = windows(w, WINDOW)
    if not len(key):
        return np.zeros(len(w.counts), np.int64)
    owner = w.owner
    key = key ^ (owner[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    ordered = np.sort(key)
    twice = np.unique(ordered[1:][ordered[1:] == ordered[:-1]])
    if not len(twice):
        return np.zeros(len(w.counts), np.int64)
    slot = np.minimum(np.searchsorted(twice, key), len(twice) - 1)
    first = at[twice[slot] == key]
    cover = np.zeros(len(w.hashes) + 1, np.int64)
    np.add.at(cover, first, 1)
    np.add.at(cover, first + WINDOW, -1)
    return np.bincount(owner[np.cumsum(cover[:-1]) > 0], minlength=len(w.counts))


def measure(df: DataFrame, model: KneserNey, seed: str = "seed", text: str = "text", rules: bool = True, keep: list[str] | None = None) -> DataFrame:
    """`df` (or its columns `keep`) with MEASURES added; whole texts, one pass, no shuffle."""
    spark = df.sparkSession
    keep = df.columns if keep is None else keep
    held = spark.sparkContext.broadcast(model)
    schema = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = measure_batch(batch.column(len(keep) + 1), batch.column(len(keep)).to_numpy().view(U64), held.value, rules)
            arrays = [pa.array(found[0], from_pandas=True), *map(pa.array, found[1:])]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], *arrays], names=[*keep, *[x.split()[0] for x in MEASURES.split(", ")]])

    return df.select(*keep, F.col(seed).alias("_q_seed"), F.col(text).alias("_q_text")).mapInArrow(run, f"{schema}, {MEASURES}")


def quartiles(scored: DataFrame, lang: str, step: float = 0.002) -> DataFrame:
    """(_lang, q1, q2, q3) of distinct (language, measure, length) values, exact to `step`."""
    binned = (
        scored.where(F.col("log10_ppl").isNotNull())
        .select(F.coalesce(lang, F.lit("\0")).alias("_lang"), F.round(F.col("log10_ppl") / step).cast("long").alias("bin"), "log10_ppl", "_bytes")
        .distinct().groupBy("_lang", "bin").agg(F.count("*").alias("n"))
    )
    by = Window.partitionBy("_lang")
    run = binned.select(
        "_lang", "bin", F.sum("n").over(by.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"), F.sum("n").over(by).alias("all")
    )
    at = lambda q: (F.min(F.when(F.col("upto") >= q * F.col("all"), F.col("bin"))) * step)
    return run.groupBy("_lang").agg(at(0.25).alias("q1"), at(0.5).alias("q2"), at(0.75).alias("q3"))


def judge(
    df: DataFrame, text: str = "text", lang: str = "lang", keep: list[str] | None = None, times: float = 8.0, least: float = 0.4, bits: int = CELL_BITS
) -> DataFrame:
    """`df` with MEASURES, `base_failed` and `kept`; the models and the bands come from all of `df`.

    Each language's model counts all its texts, so that a clean minority is measured by a model that
    knows it.  The bands are median - w and median + w with w the larger of `least` and `times` the
    distance to the quartile on that side.
    """
    bounded_batches(df.sparkSession)
    keep = df.columns if keep is None else keep
    held = [f"_k{i}" for i in range(len(keep))]
    by = F.coalesce(F.col(lang).cast("string"), F.lit("\0"))
    df = df.select(*[F.col(c).alias(k) for c, k in zip(keep, held, strict=True)], by.alias("_by"), F.xxhash64(by).alias("_seed"), F.col(text).alias("_body"))
    slim = df.select("_by", "_seed", "_body", F.octet_length("_body").alias("_bytes"))
    model = fit(stash(count_codes(slim, "_seed", "_body"), "grams"), bits)
    if text in keep:  # measured twice rather than written with its text
        of_all = measure(slim, model, "_seed", "_body", rules=False, keep=["_by", "_bytes"])
        scored = measure(df, model, "_seed", "_body", keep=[*held, "_by"])
    else:
        df = df.withColumn("_bytes", F.octet_length("_body"))
        of_all = scored = stash(measure(df, model, "_seed", "_body", keep=[*held, "_by", "_bytes"]), "measured")
    scored = with_limits(scored, "_by", stash(quartiles(of_all, "_by"), "limits"))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    inside = F.col("log10_ppl").between(
        F.col("q2") - F.greatest(F.lit(least), times * (F.col("q2") - F.col("q1"))),
        F.col("q2") + F.greatest(F.lit(least), times * (F.col("q3") - F.col("q2"))),
    )
    judged = scored.withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & F.coalesce(inside, F.lit(False)))
    added = [*[x.split()[0] for x in MEASURES.split(", ")], "base_failed", "kept"]
    return judged.select(*[F.col(k).alias(c) for c, k in zip(keep, held, strict=True)], *[F.col(c).alias(free(c, keep, "q_")) for c in added])


def with_limits(df: DataFrame, lang: str, limits: DataFrame) -> DataFrame:
    """Adds a language's quartiles; the join is by language, and broadcast only if Spark finds it small."""
    return df.withColumn("_lang", F.coalesce(lang, F.lit("\0"))).join(limits, "_lang", "left")


def op9_ngram_perplexity_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "text")
    got = judge(docs, keep=["doc_id", "lang"])
    return got.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "log10_ppl", "kept")
