"""Operator 4, benchmark decontamination by latent semantic retrieval.

Texts are cut into chunks of `CHUNK` words; a passage is `SPAN` chunks that follow each other.  Words
are hashed to 2^14 terms; the number of passages each term occurs in is counted over all documents,
and a passage is the sum of its words' inverse passage frequencies.  A randomised singular value
decomposition of these rows gives `RANK` latent dimensions: in one distributed pass over all passages
a random test matrix is multiplied by the row matrix and its transpose, and the driver rotates the
result by the eigenvectors of the Gram matrix that it implies.  The benchmark items are added with a
weight, so that their own directions are kept.

Items are taken in blocks of `ITEM_BLOCK`, each added to the same product of the passages and with a
decomposition of its own, so that neither the driver nor a broadcast holds more of them and the latent dimensions suffice for them.  Passages and items
are compared by cosine; no number of candidates is fixed.  Passages that can't match are not projected:
the check on words asks for half of an item's words, so a match holds some of its rarest words, and these
are counted first, then all its words in the passage and around it.  Of the others, word-for-word copies match whatever their cosine, and each candidate
at or above `LEAST_COSINE` is checked on words: within windows of one and a half times the item's length, the longest common
subsequence with the item over the item's length is its overlap, and the same measure of the item's
answer (its last sentence, else its last third) is the answer's.  From `COPY` on it is a copy; from
`PARAPHRASE` on it is a paraphrase if the answer reaches `ANSWER`.

Defined results: null and empty texts and items match nothing; repeated rows and items give repeated
matches; an empty table on either side gives no row; ties don't matter, since all that qualify are
returned; other columns do not matter.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from leakscope.llm.base import U64, Part, bounded_batches, find_words, free, gather_cells, input_bytes, stash, table, text_parts

TERM_BITS = 14
TERMS = 1 << TERM_BITS
CHUNK, SPAN = 32, 2
RANK, OVER = 256, 16
TEST_SEED = 3
SKETCH_TASKS, SKETCH_BYTES = 16, 64 << 20
ITEM_BLOCK = 500
LEAST_COSINE = 0.3
COPY, PARAPHRASE, ANSWER = 0.8, 0.5, 0.6


class Chunks(NamedTuple):
    terms: np.ndarray  # of each word
    of_word: np.ndarray  # each word's chunk
    of_row: np.ndarray  # chunks of row i: of_row[i] to of_row[i + 1]


def chunks_of(part: Part) -> tuple[Chunks, np.ndarray, np.ndarray]:
    """The chunks of a part, the words' hashes and their first positions by row."""
    w = find_words(part)
    per_row = -(-w.counts // CHUNK)
    of_row = np.concatenate([[0], np.cumsum(per_row)])
    owner = w.owner
    into = np.arange(len(w.hashes)) - w.first[:-1][owner]
    return Chunks((w.hashes >> U64(64 - TERM_BITS)).astype(np.int32), of_row[:-1][owner] + into // CHUNK, of_row), w.hashes, w.first


def passages_of(of_row: np.ndarray) -> np.ndarray:
    """(first, end) chunk of each passage: one for each chunk but the last ones of a row, which share the row's end."""
    out = []
    for a, b in zip(of_row[:-1], of_row[1:], strict=True):
        if b > a:
            first = np.arange(a, max(a + 1, b - SPAN + 1))
            out.append(np.stack([first, np.minimum(first + SPAN, b)], axis=1))
    return np.concatenate(out) if out else np.zeros((0, 2), np.int64)


def passage_frequencies(df: DataFrame, text: str) -> tuple[np.ndarray, int]:
    """In how many chunks each term occurs, over all documents, and the number of chunks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, any_ = np.zeros(TERMS + 1, np.int64), False
        for batch in batches:
            for part in text_parts(batch.column(0)):
                c, _, _ = chunks_of(part)
                any_ = True
                pairs = np.sort(c.of_word * TERMS + c.terms)
                if len(pairs):
                    fresh = pairs[np.concatenate([[True], pairs[1:] != pairs[:-1]])]
                    total[:TERMS] += np.bincount(fresh % TERMS, minlength=TERMS)
                total[TERMS] += c.of_row[-1]
        if any_:
            yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([zstandard.ZstdCompressor(level=1).compress(total.tobytes())], pa.binary())], names=["slice", "cells"])

    got = gather_cells(df.select(text).mapInArrow(run, "slice int, cells binary"), 1, np.int64, np.add)
    total = got[0][1] if got else np.zeros(TERMS + 1, np.int64)
    return total[:TERMS], int(total[TERMS])


def inverse_frequencies(counts: np.ndarray, n: int) -> np.ndarray:
    """log(1 + n / count): no term is without weight, so that a passage that is copied widely keeps its own."""
    return np.log1p((n + 1) / (counts + 1.0)).astype(np.float32)


class Rows(NamedTuple):
    """Unit TF-IDF rows as sorted (row, term, weight)."""

    row: np.ndarray
    term: np.ndarray
    weight: np.ndarray
    n: int


def unit_rows(row: np.ndarray, term: np.ndarray, idf: np.ndarray, n: int) -> Rows:
    key, tf = np.unique(row.astype(np.int64) * TERMS + term, return_counts=True)
    row, term = key // TERMS, key % TERMS
    weight = tf * idf[term]
    row, term, weight = row[weight > 0], term[weight > 0], weight[weight > 0]
    norm = np.sqrt(np.bincount(row, weight**2, n))
    return Rows(row, term, (weight / norm[row]).astype(np.float32), n)


def times(rows: Rows, matrix: np.ndarray) -> np.ndarray:
    """rows x matrix, a row at a time so that what is gathered stays in a core's cache."""
    out = np.zeros((rows.n, matrix.shape[1]), np.float32)
    cuts = np.searchsorted(rows.row, np.arange(rows.n + 1)).tolist()
    for i, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
        if b > a:
            out[i] = rows.weight[a:b] @ matrix.take(rows.term[a:b], axis=0)
    return out


def transposed_times(rows: Rows, y: np.ndarray, out: np.ndarray) -> None:
    """out += transposed rows x y; no term comes twice in a row."""
    cuts = np.searchsorted(rows.row, np.arange(rows.n + 1)).tolist()
    for i, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
        if b > a:
            sums = out.take(rows.term[a:b], axis=0)
            sums += rows.weight[a:b, None] * y[i]
            out[rows.term[a:b]] = sums


TEST_BLOCK = 1024  # terms that travel together
HOT = 256  # terms of the most passages, whose products are dense
WIDTH = RANK + OVER


def test_matrix() -> np.ndarray:
    """TERMS x WIDTH normal numbers, made from the seed where they are needed."""
    return np.random.Generator(np.random.PCG64(TEST_SEED)).standard_normal((TERMS, WIDTH), np.float32)


def add_passages(part: Part, idf: np.ndarray, test: np.ndarray, out: np.ndarray) -> int:
    """out += transposed rows x (rows x test) for the unit rows of a part's passages; the number of passages.

    A passage is the sum of its chunks, so both products are taken on chunks and each word counts once.
    """
    c, _, _ = chunks_of(part)
    spans = passages_of(c.of_row)
    if not len(spans):
        return 0
    key, tf = np.unique(c.of_word * TERMS + c.terms, return_counts=True)
    n = int(c.of_row[-1])
    rows = Rows(key // TERMS, key % TERMS, (tf * idf[key % TERMS]).astype(np.float32), n)
    square = np.zeros(len(spans))
    inside = [np.where(spans[:, 0] + k < spans[:, 1], spans[:, 0] + k, -1) for k in range(SPAN)]
    for lag in range(SPAN):  # products of the chunks that lie so far apart
        at = np.minimum(np.searchsorted(key, key + lag * TERMS), len(key) - 1)
        same = key[at] == key + lag * TERMS
        dots = np.append(np.bincount(rows.row[same], rows.weight[same].astype(np.float64) * rows.weight[at[same]], n), 0.0)
        for k in range(SPAN - lag):
            square += (1 + (lag > 0)) * np.where(inside[k + lag] >= 0, dots[inside[k]], 0.0)
    scale = (1 / np.sqrt(np.maximum(square, 1e-24))).astype(np.float32)[:, None]
    hot = np.sort(np.argpartition(idf, HOT)[:HOT])
    slot = np.full(TERMS, -1)
    slot[hot] = np.arange(HOT)
    column = slot[rows.term]
    dense = np.zeros((n, HOT), np.float32)
    dense[rows.row[column >= 0], column[column >= 0]] = rows.weight[column >= 0]
    rows = Rows(rows.row[column < 0], rows.term[column < 0], rows.weight[column < 0], n)
    chunk_y = np.concatenate([times(rows, test), np.zeros((1, test.shape[1]), np.float32)])  # the last row is no chunk's
    chunk_y[:-1] += dense @ test[hot]
    y = sum(chunk_y[i] for i in inside) * scale**2
    back = np.zeros_like(chunk_y)
    for i in inside:  # no chunk comes twice in one of these
        back[i] += y
    transposed_times(rows, back[:-1], out)
    out[hot] += dense.T @ back[:-1]
    return len(spans)


def sketch(df: DataFrame, text: str, idf: np.ndarray) -> tuple[np.ndarray, int]:
    """Transposed rows x (rows x test matrix) over the passages of all documents, and their number.

    One pass; each task returns a whole table, so the tasks are fewer than the splits of the input."""
    held = df.sparkSession.sparkContext.broadcast(idf)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, test, total, n = held.value, test_matrix(), np.zeros((TERMS, WIDTH), np.float32), 0
        for batch in batches:
            for part in text_parts(batch.column(0)):
                n += add_passages(part, weights, test, total)
        if n:
            pack = zstandard.ZstdCompressor(level=1)
            blocks = [(b // TEST_BLOCK, x) for b in range(0, TERMS, TEST_BLOCK) if (x := total[b : b + TEST_BLOCK]).any()]
            for at, x in [*blocks, (-1, np.array([n], np.int64))]:
                yield pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([pack.compress(x.tobytes())], pa.binary())], names=["slice", "cells"])

    def add(x: np.ndarray, y: np.ndarray) -> np.ndarray:  # the number is as long as two cells of four bytes
        return (x.view(np.int64) + y.view(np.int64)).view(np.float32) if len(x) == 2 else x + y

    few = df.select(text).coalesce(max(SKETCH_TASKS, input_bytes(df) // SKETCH_BYTES))
    out, n = np.zeros((TERMS, WIDTH), np.float32), 0
    for at, x in gather_cells(few.mapInArrow(run, "slice int, cells binary"), 16, np.float32, add):
        if at < 0:
            n = int(x.view(np.int64)[0])
        else:
            out[at * TEST_BLOCK : (at + 1) * TEST_BLOCK] = x.reshape(-1, WIDTH)
    return out, n


def fit(sketched: np.ndarray, n: int, items: Rows) -> np.ndarray:
    """TERMS x RANK right singular vectors of all passages and the items, from the sketch of the passages.

    The Gram matrix is taken as the sketch times the inverse of its product with the test matrix times the
    transposed sketch, moved a little from zero, so no second pass is needed."""
    test = test_matrix()
    z = sketched.copy()
    transposed_times(items, np.float32(2 * max(1, n) / max(1, items.n)) * times(items, test), z)
    z += np.float32(1e-6 * max(float(np.linalg.norm(z)), 1e-12) / TERMS**0.5) * test
    cuts = [slice(b, b + TEST_BLOCK) for b in range(0, TERMS, TEST_BLOCK)]  # so that little is held twice on the driver
    core = sum(test[b].T.astype(np.float64) @ z[b] for b in cuts)
    values, vectors = np.linalg.eigh((core + core.T) / 2)
    keep = values > 1e-9 * values[-1]
    turn = vectors[:, keep] / np.sqrt(values[keep])
    z = np.concatenate([z[b] @ turn for b in cuts])
    values, vectors = np.linalg.eigh(z.T @ z)
    some = np.flatnonzero(values > 1e-12 * values[-1])[::-1][:RANK]
    return np.ascontiguousarray(z @ (vectors[:, some] / np.sqrt(values[some])), np.float32)


# --- checks on words ------------------------------------------------------------------------------


class Item(NamedTuple):
    item_id: object
    words: np.ndarray
    answer: np.ndarray
    masks: dict[int, int]
    answer_masks: dict[int, int]


def make_item(item_id: object, text: str | None) -> Item:
    raw = (text or "").encode()
    whole = find_words(Part(0, np.frombuffer(raw, np.uint8), np.array([0, len(raw)])))
    n = len(whole.hashes)
    ends = [i for i in range(n - 1) if raw[whole.ends[i] - 1 : whole.ends[i]] in (b".", b"!", b"?") or b"\n" in raw[whole.ends[i] : whole.starts[i + 1]]]
    first = next((e + 1 for e in reversed(ends) if 3 <= n - e - 1 <= max(3, n // 2)), n - max(1, n // 3))
    answer = whole.hashes[first:]
    return Item(item_id, whole.hashes, answer, _masks(whole.hashes), _masks(answer))


def _masks(h: np.ndarray) -> dict[int, int]:
    out: dict[int, int] = {}
    for i, x in enumerate(h.tolist()):
        out[x] = out.get(x, 0) | (1 << i)
    return out


def common_subsequence(masks: dict[int, int], n: int, other: list[int]) -> int:
    """Length of the longest common subsequence, a machine word of rows at a time."""
    full = (1 << n) - 1
    v = full
    for x in other:
        u = v & masks.get(x, 0)
        if u:
            v = ((v + u) | (v - u)) & full
    return n - v.bit_count()


def may_match(item: Item, region: list[int]) -> bool:
    """Whether a region holds enough of the item's words; the longest common subsequence can't be longer."""
    return sum(map(item.masks.__contains__, region)) >= PARAPHRASE * len(item.words)


def check(item: Item, region: list[int]) -> tuple[float, float]:
    """(overlap, answer's overlap) of the best window of a region."""
    n = len(item.words)
    known = item.masks.__contains__
    hits = list(map(known, region))
    if not n or sum(hits) < PARAPHRASE * n:  # the longest common subsequence can't be longer
        return 0.0, 0.0
    size, step = max(4, n + n // 2), max(1, n // 4)
    best = (0.0, 0.0)
    for a in range(0, max(1, len(region) - size + step), step):
        b = min(len(region), a + size)
        if sum(hits[a:b]) < max(PARAPHRASE, best[0]) * n:
            continue
        words = region[a:b]
        overlap = common_subsequence(item.masks, n, words) / n
        if overlap > best[0]:
            best = overlap, common_subsequence(item.answer_masks, len(item.answer), words) / max(1, len(item.answer))
    return best


def verdict(overlap: float, answer: float) -> str | None:
    if overlap >= COPY:
        return "copy"
    return "paraphrase" if overlap >= PARAPHRASE and answer >= ANSWER else None


# --- the operator -----------------------------------------------------------------------------------


def matches(df: DataFrame, bench: DataFrame, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text", least: float = LEAST_COSINE, block: int = ITEM_BLOCK) -> DataFrame:
    """(key, item id, cosine, overlap, answer, verdict): every document and item that match."""
    spark = df.sparkSession
    bounded_batches(spark)
    names = [key, *[free(c, [key], "_") for c in (item_key,)]]
    names += [free(c, names) for c in ("cosine", "overlap", "answer", "verdict")]
    schema = f"k {df.schema[key].dataType.simpleString()}, i {bench.schema[item_key].dataType.simpleString()}, cosine double, overlap double, answer double, verdict string"
    df = df.select(F.col(key).alias("k"), F.col(text).alias("t"))
    order = Window.orderBy("i", "t")
    items = bench.select(F.col(item_key).alias("i"), F.col(item_text).alias("t")).where(F.coalesce("t", F.lit("")) != "")
    n_items = items.count()
    if n_items > block:
        items = stash(items.withColumn("_block", F.floor((F.row_number().over(order) - 1) / block).cast("long")), "items")
    else:
        items = items.withColumn("_block", F.lit(0))
    counts, n = passage_frequencies(df, "t") if n_items else (np.zeros(TERMS, np.int64), 0)
    idf = inverse_frequencies(counts, n)
    sketched, n_passages = sketch(df, "t", idf) if n_items else (np.zeros((TERMS, WIDTH), np.float32), 0)
    found = spark.createDataFrame([], schema)
    for at in range(-(-n_items // block)):
        rows = items.where(F.col("_block") == at).orderBy("i", "t").collect()
        held = [x for x in (make_item(r["i"], r["t"]) for r in rows) if len(x.words)]
        if not held:
            continue
        lengths = [len(x.words) for x in held]
        terms = (np.concatenate([x.words for x in held]) >> U64(64 - TERM_BITS)).astype(np.int64)
        item_rows = unit_rows(np.repeat(np.arange(len(held)), lengths), terms, idf, len(held))
        vectors = fit(sketched, n_passages, item_rows)
        latent = times(item_rows, vectors)
        latent /= np.maximum(np.linalg.norm(latent, axis=1, keepdims=True), 1e-12)
        one = _search(df, "k", "t", held, latent, vectors, idf, least, schema)
        found = one if n_items <= block else found.unionByName(one)
    return found.select(*[F.col(c.strip().split()[0]).alias(name) for c, name in zip(schema.split(","), names, strict=True)])


def _search(df: DataFrame, key: str, text: str, items: list[Item], latent: np.ndarray, vectors: np.ndarray, idf: np.ndarray, least: float, schema: str) -> DataFrame:
    held = df.sparkSession.sparkContext.broadcast((items, latent, vectors, idf, telling_words(items, idf)))
    names = [x.strip().split()[0] for x in schema.split(",")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, directions, matrix, weights, telling = held.value
        matrix = matrix * weights[:, None]  # once a task, not once a word
        id_type = pa.array([x.item_id for x in own]).type
        for batch in batches:
            out: list[tuple] = []
            for part in text_parts(batch.column(1)):
                for row, item, *rest in candidates(part, own, directions, matrix, least, telling):
                    out.append((part.first + row, own[item].item_id, *rest))
            keys = batch.column(0).take(pa.array([x[0] for x in out], pa.int64()))
            yield pa.RecordBatch.from_arrays(
                [keys, pa.array([x[1] for x in out], id_type), *[pa.array([x[j] for x in out], pa.float64()) for j in (2, 3, 4)], pa.array([x[5] for x in out], pa.string())], names=names
            )

    return df.select(key, text).mapInArrow(run, schema)


class Telling(NamedTuple):
    """The rarest words of each item, as sorted hashes with the items they belong to, and how many of
    them a text must hold to pass the check on words."""

    keys: np.ndarray
    cuts: np.ndarray
    owners: np.ndarray
    least: np.ndarray


def telling_words(items: list[Item], idf: np.ndarray, share: float = 0.6) -> Telling:
    """A text that passes misses less than the part PARAPHRASE allows of an item's words, so of its k
    rarest words it holds k less these misses at least."""
    pairs, least = [], []
    for i, x in enumerate(items):
        n = len(x.words)
        k = min(n, int(np.ceil(share * n)) + 1)
        rare = np.argsort(-idf[(x.words >> U64(64 - TERM_BITS)).astype(np.int64)], kind="stable")[:k]
        least.append(max(1, k - (n - int(np.ceil(PARAPHRASE * n - 1e-9)))))
        pairs += [(h, i) for h in set(x.words[rare].tolist())]
    pairs.sort()
    keys, first = np.unique(np.array([h for h, _ in pairs], np.uint64), return_index=True)
    return Telling(keys, np.append(first, len(pairs)), np.array([i for _, i in pairs], np.int64), np.array(least, np.int64))


PASSAGES = 1024  # that are looked at together


def reach_of(item: Item) -> int:
    """So many words before and after a passage may belong to a copy of the item."""
    return max(0, len(item.words) + CHUNK - SPAN * CHUNK)


def sharing(hashes: np.ndarray, of_word: np.ndarray, of_row: np.ndarray, spans: np.ndarray, row: np.ndarray, items: list[Item], telling: Telling) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(passages, items) that share enough telling words; all others would fail the check on words."""
    at = np.minimum(np.searchsorted(telling.keys, hashes), len(telling.keys) - 1)
    hit = np.flatnonzero(telling.keys[at] == hashes)
    first, count = telling.cuts[at[hit]], telling.cuts[at[hit] + 1] - telling.cuts[at[hit]]
    place = np.repeat(first, count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
    chunk, owner = np.repeat(of_word[hit], count), telling.owners[place]
    margin = np.array([-(-reach_of(x) // CHUNK) for x in items])
    widest, m = int(margin.max()), len(items)
    for a in range(0, len(spans), PASSAGES):
        some = spans[a : a + PASSAGES]
        begin, end = max(0, int(some[0, 0]) - widest), int(some[:, 1].max()) + widest
        lo, hi = np.searchsorted(chunk, (begin, end))
        total = np.zeros((end - begin + 1, m), np.int32)
        total[1:] = np.bincount((chunk[lo:hi] - begin) * m + owner[lo:hi], minlength=(end - begin) * m).reshape(-1, m).cumsum(axis=0)
        row_first, row_end = of_row[row[a : a + PASSAGES]], of_row[row[a : a + PASSAGES] + 1]
        found_p, found_i = [], []
        for e in np.unique(margin).tolist():
            which = np.flatnonzero(margin == e)
            left, right = np.maximum(some[:, 0] - e, row_first) - begin, np.minimum(some[:, 1] + e, row_end) - begin
            p, i = np.nonzero(total[right][:, which] - total[left][:, which] >= telling.least[which])
            found_p.append(a + p)
            found_i.append(which[i])
        yield np.concatenate(found_p), np.concatenate(found_i)


def latent_of(chunks: np.ndarray, c: Chunks, cuts: np.ndarray, matrix: np.ndarray) -> np.ndarray:
    """Sums of the words' latent rows for each of these chunks."""
    size = cuts[chunks + 1] - cuts[chunks]
    words = np.repeat(cuts[chunks], size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
    return times(Rows(np.repeat(np.arange(len(chunks)), size), c.terms[words], np.ones(len(words), np.float32), len(chunks)), matrix)


def holds(region: np.ndarray, words: np.ndarray) -> bool:
    """Whether the words stand in the region one after the other."""
    n = len(words)
    return any(np.array_equal(region[k : k + n], words) for k in np.flatnonzero(region[: max(0, len(region) - n + 1)] == words[0]).tolist())


def candidates(part: Part, items: list[Item], directions: np.ndarray, matrix: np.ndarray, least: float, telling: Telling) -> Iterator[tuple[int, int, float, float, float, str]]:
    """Checked matches of a part: row, item, cosine, overlap, answer's overlap, verdict.  `matrix` has
    the latent rows of the terms times their inverse frequencies."""
    c, hashes, first = chunks_of(part)
    if not c.of_row[-1]:
        return
    spans = passages_of(c.of_row)
    row_of_passage = np.searchsorted(c.of_row, spans[:, 0], side="right") - 1
    cuts = np.searchsorted(c.of_word, np.arange(c.of_row[-1] + 1))
    reach = np.array([reach_of(x) for x in items])
    best: dict[tuple[int, int], tuple[float, float, float]] = {}
    for passages, owners in sharing(hashes, c.of_word, c.of_row, spans, row_of_passage, items, telling):
        rows, extra = row_of_passage[passages], reach[owners]
        begin, end = first[rows], first[rows + 1]
        lo = np.maximum(begin, begin + (spans[passages, 0] - c.of_row[rows]) * CHUNK - extra)
        hi = np.minimum(end, begin + (spans[passages, 1] - c.of_row[rows]) * CHUNK + extra)
        hopeful = [k for k, (i, a, b) in enumerate(zip(owners.tolist(), lo.tolist(), hi.tolist(), strict=True)) if may_match(items[i], hashes[a:b].tolist())]
        if not hopeful:
            continue
        passages, owners, rows, lo, hi = (x[hopeful] for x in (passages, owners, rows, lo, hi))
        some, of = np.unique(passages, return_inverse=True)
        needed = np.unique(np.concatenate([np.minimum(spans[some, 0] + k, spans[some, 1] - 1) for k in range(SPAN)]))
        sums = latent_of(needed, c, cuts, matrix)
        whole = sums[np.searchsorted(needed, spans[some, 0])]
        for k in range(1, SPAN):
            more = spans[some, 0] + k < spans[some, 1]
            whole[more] += sums[np.searchsorted(needed, spans[some[more], 0] + k)]
        whole /= np.maximum(np.linalg.norm(whole, axis=1, keepdims=True), 1e-12)
        cos = np.concatenate([np.einsum("ij,ij->i", whole[of[a : a + (1 << 14)]], directions[owners[a : a + (1 << 14)]]) for a in range(0, len(of), 1 << 14)])
        for row, i, x, a, b in zip(rows.tolist(), owners.tolist(), cos.tolist(), lo.tolist(), hi.tolist(), strict=True):
            region = hashes[a:b]
            if holds(region, items[i].words):
                got = (1.0, 1.0)
            elif x >= least:
                got = check(items[i], region.tolist())
            else:
                continue
            if got[0]:
                best[row, i] = max((*got, x), best.get((row, i), (0.0, 0.0, -1.0)))
    for (row, i), (overlap, answer, cosine) in sorted(best.items()):
        said = verdict(overlap, answer)
        if said:
            yield row, i, cosine, overlap, answer, said


def op4_latent_semantic_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return matches(docs, table(spark, sf_dir, "benchmark").select("item_id", "text"))
