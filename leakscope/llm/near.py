"""Operator 3, exact similarity join on word shingles by universe partition and pigeonhole.

Sets.  A document's set holds the hashes of its distinct runs of five words (one run of all words if
there are fewer).  Equal sets form a class, named by a digest of the set, and are handled once.

Bands.  Sizes fall into bands that grow by 4/3, so linked sets lie in one band or in two that follow
each other; a pair is looked for in the partition of its larger set's band.  There two linked sets
of a and b shingles differ in at most H = floor((a + b) / 7) of them.

Segments.  In a band's partition shingles are hashed to m segments (in small bands every shingle is
a segment of its own).  A set has a subset in each segment; a subset is named by a sum of mixed
hashes, so taking one shingle out is one subtraction.  A plain segment of weight 1 is indexed by its
subset; a segment of weight 2 by its subset and all subsets short of one shingle, which meet
whenever the two sides differ in at most one.  Segments that don't meet use up their weight of the H
differences, so segments of weight W(A) - H at least meet.  A set may therefore leave out
W(A) - H - 1 plain segments; it leaves out the most frequent ones, in an order all sets share: a
bounded table of shingle counts over the whole corpus, then the subset's name.  (If no weight-2
segment meets, the rarest plain segment that meets is kept by both sides.)  Sets whose weight doesn't
exceed H are indexed by their rarest single shingles too.  How many segments get weight 2 in a band
is decided by cost: what their extra entries cost against the candidates that the frequent plain
segments, which they allow to leave out, would make.

Candidates.  Index entries are packed into binary blocks by bucket.  Sets that share an entry form a
run.  Each set has a bitmap: the parity of how many of its shingles fall into each of 4 to 8 times as
many cells.  Two bitmaps differ in no more cells than the sets in shingles, so the bound H on bitmaps
rules out pairs without error, and leaves few that are not linked.  Each run proposes a spanning forest
of the pairs that the bound allows.  Two linked sets share a run and the bound allows them, so they lie
in one component of the proposals; and a large group of copies makes about as many rows as it has members.

Links.  The sets of a component of the proposals meet in groups of bounded size, where the exact
intersections of all pairs are counted (by products of incidence matrices where there are many).  Each
class gets the number of documents it is linked with, and a spanning forest of the links gives the
components, without a row for any pair; `linked_pairs` returns the pairs.  No link is lost.

Defined results: null or wordless texts have the empty set and no link; repeated rows are in one
class; null ids are allowed (a class without any id has a null component); an empty table gives no
row; other columns do not matter.
"""

from __future__ import annotations

import functools
from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from leakscope.llm.base import _STEP, U64, Part, bounded_batches, buckets_for, find_words, free, gather_cells, mix, release, stash, table, text_parts, windows

SHINGLE = 5
ABOVE, OF = 75, 100
CELL_BITS = 20
SMALL = 24
GOLD, SILVER = U64(0x9E3779B97F4A7C15), U64(0xD6E8FEB86659FD93)


# --- sets --------------------------------------------------------------------------------------


def row_sets(part: Part) -> list[np.ndarray]:
    """The sorted set of each row of a part."""
    w = find_words(part)
    keys, at = windows(w, SHINGLE)
    cuts = np.searchsorted(at, w.first)
    out = []
    for i, n in enumerate(w.counts):
        if n >= SHINGLE:
            out.append(np.unique(keys[cuts[i] : cuts[i + 1]]))
        elif n:
            h = w.hashes[w.first[i] : w.first[i + 1]]
            out.append(mix((h * np.array(_STEP[:n], U64)).sum(keepdims=True) ^ U64(int(n) << 56)))
        else:
            out.append(np.zeros(0, U64))
    return out


def digest(s: np.ndarray) -> int:
    """A class's name: a 64-bit digest of the set as a signed number."""
    return int(mix((mix(s ^ GOLD)).sum(keepdims=True) + np.array([len(s)], U64) * SILVER).view(np.int64)[0])


def parity(s: np.ndarray) -> bytes:
    """A bitmap of the set: whether an odd number of shingles falls into each cell."""
    cells = 1 << min(20, max(6, len(s).bit_length() + 2))
    odd = np.bincount((s & U64(cells - 1)).astype(np.int64), minlength=cells) & 1
    return np.packbits(odd.astype(np.uint8)).tobytes()


def fold(bits: np.ndarray, size: int) -> np.ndarray:
    """The bitmap of a set in fewer cells: halves combined until it has `size` bytes."""
    while len(bits) > size:
        half = len(bits) // 2
        bits = bits[:half] ^ bits[half:]
    return bits


# --- bounded tables gathered from all tasks -----------------------------------------------------


def _sliced(table_: np.ndarray, slices: int) -> list[tuple[int, bytes]]:
    pack = zstandard.ZstdCompressor(level=1)
    return [(i, pack.compress(x.tobytes())) for i, x in enumerate(table_.reshape(slices, -1)) if x.any()]


SLICES = 32


def scan(df: DataFrame, key: str, text: str) -> DataFrame:
    """Rows (key, n, cid, bits) of all documents and, with `slice` set, each task's shingle counts."""
    kind = df.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(1 << CELL_BITS, np.uint32)
        key_type = None
        for batch in batches:
            ns, cids, bits = [], [], []
            key_type = batch.column(0).type
            for part in text_parts(batch.column(1)):
                sets = row_sets(part)
                ns += [len(s) for s in sets]
                cids += [digest(s) for s in sets]
                bits += [parity(s) for s in sets]
                every = np.concatenate(sets)
                cells += np.bincount((every >> U64(64 - CELL_BITS)).astype(np.int64), minlength=len(cells)).astype(np.uint32)
            n = len(ns)
            yield _batch(batch.column(0), ns, cids, bits, [None] * n, [None] * n)
        if key_type is not None:
            got = _sliced(cells, SLICES)
            n = len(got)
            yield _batch(pa.nulls(n, key_type), [None] * n, [None] * n, [None] * n, [x for x, _ in got], [x for _, x in got])

    def _batch(keys: pa.Array, ns: list, cids: list, bits: list, at: list, cells: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [keys, pa.array(ns, pa.int64()), pa.array(cids, pa.int64()), pa.array(bits, pa.binary()), pa.array(at, pa.int32()), pa.array(cells, pa.binary())],
            names=["_key", "n", "cid", "bits", "slice", "cells"],
        )

    return df.select(F.col(key).alias("_key"), F.col(text).alias("_text")).mapInArrow(run, f"_key {kind}, n long, cid long, bits binary, slice int, cells binary")


# --- index entries ------------------------------------------------------------------------------


@functools.cache
def band_starts() -> np.ndarray:
    """The least size of each band: powers of 4/3, rounded up."""
    out, k = [], 0
    while not out or out[-1] < 1 << 40:
        out.append(-(-(4**k) // 3**k))
        k += 1
    return np.array(out, np.int64)


def band_of(size: int) -> int:
    return int(np.searchsorted(band_starts(), size, side="right")) - 1


def partitions_of(size: int) -> list[tuple[int, int]]:
    """(band, H) of the partitions that a set of this size belongs to."""
    own, most = band_of(size), size * OF // ABOVE
    last = int(band_starts()[own + 1]) - 1
    out = [(own, (size + min(most, last)) // 7)]
    if most > last:
        out.append((own + 1, (size + most) // 7))
    return out


def allocate(counts: np.ndarray, bands: dict[int, int], entry: float = 1.0, pair: float = 0.2) -> dict[int, tuple[int, int]]:
    """(segments, how many of them have weight 2) for each band; 0 segments: single shingles.

    `bands` has the number of sets by band.  The share of shingle occurrences in frequent cells tells
    how many frequent plain segments a set has, and the mean count there how many candidates one makes.
    """
    hot = counts > 4 * counts.mean() + 4
    total = float(counts.sum()) or 1.0
    share = float(counts[hot].sum()) / total
    each = float((counts[hot].astype(float) ** 2).sum()) / max(1.0, float(counts[hot].sum()))
    docs = max(1, sum(bands.values()))
    out = {}
    for k in range(len(band_starts()) - 1):
        top = int(band_starts()[k + 1]) - 1
        if top < SMALL:
            out[k] = (0, 0)
            continue
        m = int(1.2 * top)  # about one shingle a segment: half of the segments may be left out
        spare = max(0.0, m * (1 - np.exp(-top / m)) - 2 * top / 7 - 1)
        over = share * m - spare
        gain = 2 * pair * each * bands.get(k, 0) / docs
        double = int(-(-over // 2)) if over > 0 and gain > entry * (1 + top / m) else 1
        out[k] = (m, max(1, min(double, m // 4)))
    return out


def entries(s: np.ndarray, band: int, spare: int, shape: tuple[int, int], levels: np.ndarray) -> np.ndarray:
    """The index entries of a set in a band's partition; `spare` is H."""
    m, double = shape
    salt = U64((band + 1) * int(GOLD) % (1 << 64))
    cell = levels[(s >> U64(64 - CELL_BITS)).astype(np.int64)]
    if not m:
        return _rarest(mix(s + salt), cell, spare + 1)
    r = mix(s + salt)
    segment = ((r >> U64(32)) * U64(m)) >> U64(32)
    order = np.argsort(segment, kind="stable")
    segment = segment[order]
    first = np.flatnonzero(np.concatenate([[True], segment[1:] != segment[:-1]]))
    size = np.diff(np.append(first, len(s)))
    value = mix(r ^ SILVER)[order]
    total = np.add.reduceat(value, first)
    name = segment[first] * SILVER + salt
    whole = mix(total + name)
    cold = np.minimum.reduceat(cell[order], first)
    two = segment[first] < double
    weight = int((~two).sum() + (two & (size > 1)).sum() + two.sum())
    plain = whole[~two]
    keep = len(plain) - min(len(plain), max(0, weight - spare - 1))
    out = [whole[two], _rarest(plain, cold[~two], keep)]
    if two.any():
        owner = np.repeat(np.arange(len(first)), size)
        at = np.flatnonzero((two & (size > 1))[owner])
        out.append(mix(total[owner[at]] - value[at] + name[owner[at]]))
    if weight <= spare:
        out.append(_rarest(mix((s + salt) ^ GOLD), cell, spare + 1))
    return np.concatenate(out)


def _rarest(names: np.ndarray, cold: np.ndarray, n: int) -> np.ndarray:
    if n >= len(names):
        return names
    return names[np.lexsort((names, cold))[:n]]


SIG_BYTES = 6


def index_blocks(df: DataFrame, text: str, levels: np.ndarray, shapes: dict[int, tuple[int, int]], buckets: int) -> DataFrame:
    """(bucket, entries, classes): packed arrays of entry names (48 bits) and class names."""
    held = df.sparkSession.sparkContext.broadcast((levels, shapes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells, plan = held.value
        names, classes, sizes, waiting = [], [], [], 0
        seen: set[int] = set()
        for batch in batches:
            for part in text_parts(batch.column(0)):
                for s in row_sets(part):
                    cid = digest(s)
                    if not len(s) or cid in seen:
                        continue
                    if len(seen) > 300_000:
                        seen.clear()
                    seen.add(cid)
                    got = [entries(s, k, spare, plan[k], cells) for k, spare in partitions_of(len(s))]
                    names += got
                    classes.append(cid)
                    sizes.append(sum(map(len, got)))
                    waiting += sizes[-1]
                if waiting > 1_500_000:
                    yield flush(names, classes, sizes)
                    names, classes, sizes, waiting = [], [], [], 0
        if waiting:
            yield flush(names, classes, sizes)

    def flush(names: list, classes: list, sizes: list) -> pa.RecordBatch:
        sig = np.concatenate(names)
        cid = np.repeat(np.array(classes, np.int64), sizes)
        bucket = ((sig & U64(0x3FFFFF)) % U64(buckets)).astype(np.uint32)
        order = np.argsort(bucket, kind="stable")
        bucket, short = bucket[order], (sig[order] >> U64(16))
        raw = np.ascontiguousarray(short.view(np.uint8).reshape(-1, 8)[:, :SIG_BYTES])
        cid = cid[order]
        first = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))
        last = np.append(first[1:], len(bucket))
        return pa.RecordBatch.from_arrays(
            [
                pa.array(bucket[first].astype(np.int32)),
                pa.array([raw[a:b].tobytes() for a, b in zip(first, last, strict=True)], pa.binary()),
                pa.array([cid[a:b].tobytes() for a, b in zip(first, last, strict=True)], pa.binary()),
            ],
            names=["bucket", "entries", "classes"],
        )

    return df.select(text).mapInArrow(run, "bucket int, entries binary, classes binary")


def find_runs(blocks: DataFrame) -> DataFrame:
    """(run, members): the classes that share an entry, each group of classes once a bucket."""

    def bucket(t: pa.Table) -> pa.Table:
        raw = np.frombuffer(b"".join(x.as_py() for x in t.column("entries")), np.uint8).reshape(-1, SIG_BYTES)
        sig = np.zeros((len(raw), 8), np.uint8)
        sig[:, :SIG_BYTES] = raw
        sig = sig.view(U64).ravel()
        cid = np.frombuffer(b"".join(x.as_py() for x in t.column("classes")), np.int64)
        order = np.argsort(sig)
        sig, cid = sig[order], cid[order]
        same = sig[1:] == sig[:-1]
        shared = np.concatenate([[False], same]) | np.concatenate([same, [False]])
        sig, cid = sig[shared], cid[shared]
        order = np.lexsort((cid, sig))
        sig, cid = sig[order], cid[order]
        new = np.ones(len(sig), bool)
        new[1:] = (sig[1:] != sig[:-1]) | (cid[1:] != cid[:-1])
        sig, cid = sig[new], cid[new]
        first = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]])) if len(sig) else np.zeros(0, np.int64)
        size = np.diff(np.append(first, len(sig)))
        sums = np.add.reduceat(mix(cid.view(U64)), first) if len(first) else np.zeros(0, U64)
        names = mix(sums + size.astype(U64)).view(np.int64)
        first, size, names = first[size > 1], size[size > 1], names[size > 1]
        names, once = np.unique(names, return_index=True)
        first, size = first[once], size[once]
        at = np.repeat(first, size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        members = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(size)]), pa.int32()), pa.array(cid[at]))
        return pa.table({"run": pa.array(names), "members": members})

    return blocks.groupBy("bucket").applyInArrow(bucket, "run long, members array<long>")


# --- exact checks -------------------------------------------------------------------------------


def propose(runs: DataFrame, bits: DataFrame) -> DataFrame:
    """(a, b): a spanning forest of the pairs of each run that the bitmaps allow."""
    members = runs.select("run", F.explode("members").alias("cid"))
    rows = members.join(bits, "cid").select("run", "cid", "n", "bits").repartition("run").sortWithinPartitions("run")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from map(of_runs, _whole_groups(batches))

    def of_runs(t: pa.Table) -> pa.RecordBatch:
        ids, cid, n = (t.column(c).to_numpy() for c in ("run", "cid", "n"))
        raw = t.column("bits")
        maps = [np.frombuffer(x.as_buffer(), np.uint8) for x in raw]
        cuts = np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1], [True]])) if len(ids) else np.zeros(1, np.int64)
        found = [allowed_forest(cid[lo:hi], n[lo:hi], maps[lo:hi]) for lo, hi in zip(cuts[:-1], cuts[1:], strict=True)]
        cols = [np.concatenate(x) for x in zip(*found, strict=True)] if found else [np.zeros(0, np.int64)] * 2
        return pa.RecordBatch.from_arrays([pa.array(x) for x in cols], names=["a", "b"])

    return rows.mapInArrow(run, "a long, b long")


def _whole_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables of whole groups from batches that are sorted by their first column."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        if held[0].column(0)[0] != batch.column(0)[-1]:
            whole = pa.Table.from_batches(held).combine_chunks()
            ids = whole.column(0).to_numpy()
            tail = int(np.searchsorted(ids, ids[-1]))
            yield whole.slice(0, tail)
            held = whole.slice(tail).to_batches()
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def allowed_forest(cid: np.ndarray, n: np.ndarray, maps: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the pairs of a run's members that the bitmaps allow."""
    order = np.argsort(cid)
    cid, n = cid[order], n[order]
    least = min(map(len, maps))
    table_ = np.ascontiguousarray([fold(maps[i], least) for i in order]).view(U64)

    def near(i: int, others: np.ndarray) -> np.ndarray:
        others = others[OF * np.minimum(n[others], n[i]) >= ABOVE * np.maximum(n[others], n[i])]
        if not len(others):
            return others
        return others[7 * np.bitwise_count(table_[others] ^ table_[i]).sum(axis=1, dtype=np.int64) <= n[others] + n[i]]

    a, b = spanning_forest(len(cid), near)
    a, b = cid[a], cid[b]
    return np.minimum(a, b), np.maximum(a, b)


def spanning_forest(n: int, near: Callable[[int, np.ndarray], np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Edges of a spanning forest over 0..n-1; `near(i, others)` says which of the others i is joined with."""
    found_a, found_b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    left = np.arange(n)
    queue: list[int] = []
    while len(left):
        if not queue:
            queue, left = [int(left[0])], left[1:]
        i = queue.pop(0)
        got = near(i, left)
        if len(got):
            found_a.append(np.full(len(got), i))
            found_b.append(got)
            queue += got.tolist()
            left = left[~np.isin(left, got, assume_unique=True)]
    return np.concatenate(found_a), np.concatenate(found_b)


def wanted_filter(ids: DataFrame, most_bits: int = 27) -> np.ndarray:
    """A bitmap of class names of bounded size (2^27 bits at most); more names make it pass more."""
    n = ids.count()
    bits = min(most_bits, max(15, (16 * n).bit_length()))
    dtype = np.uint8

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(1 << bits, bool)
        any_ = False
        for batch in batches:
            any_ = True
            cells[(mix(batch.column(0).to_numpy().view(U64)) >> U64(64 - bits)).astype(np.int64)] = True
        if any_:
            got = _sliced(np.packbits(cells), SLICES)
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in got], pa.int32()), pa.array([x for _, x in got], pa.binary())], names=["slice", "cells"])

    out = np.zeros((SLICES, (1 << bits) // 8 // SLICES), dtype)
    for at, x in gather_cells(ids.mapInArrow(run, "slice int, cells binary"), SLICES, dtype, np.bitwise_or):
        out[at] = x
    return np.unpackbits(out.ravel()).astype(bool)


def sets_of(df: DataFrame, text: str, wanted: np.ndarray) -> DataFrame:
    """(cid, shingles) of the classes that pass the filter, recomputed from the texts."""
    held = df.sparkSession.sparkContext.broadcast(np.packbits(wanted))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bitmap = np.unpackbits(held.value)
        shift = U64(64 - (len(bitmap).bit_length() - 1))
        seen: set[int] = set()
        for batch in batches:
            cids, sets = [], []
            for part in text_parts(batch.column(0)):
                for s in row_sets(part):
                    cid = digest(s)
                    at = int(mix(np.array([cid]).view(U64))[0] >> shift)
                    if not len(s) or not bitmap[at] or cid in seen:
                        continue
                    if len(seen) > 300_000:
                        seen.clear()
                    seen.add(cid)
                    cids.append(cid)
                    sets.append(np.ascontiguousarray(s.astype(">u8").view(np.uint8).reshape(-1, 8)[:, :SIG_BYTES]).tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(cids, pa.int64()), pa.array(sets, pa.binary())], names=["cid", "shingles"])

    return df.select(text).mapInArrow(run, "cid long, shingles binary").groupBy("cid").agg(F.first("shingles").alias("shingles"))


def _back(x: pa.Scalar) -> np.ndarray:
    raw = np.zeros((len(x.as_buffer()) // SIG_BYTES, 8), np.uint8)
    raw[:, 2:] = np.frombuffer(x.as_buffer(), np.uint8).reshape(-1, SIG_BYTES)
    return raw.view(">u8").ravel().astype(U64)


def components(links: DataFrame) -> DataFrame:
    """(cid, label) of all linked classes; equal labels for one component.

    Every node takes the smallest name among itself and its neighbours, links are redrawn between
    these names, and so on until none is left; then the names are followed through the rounds.
    """
    rounds = []
    left = stash(links.select("a", "b").where("a <> b").distinct(), "links")
    while not left.isEmpty():
        both = left.union(left.select("b", "a"))
        step = stash(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("cid"), F.least("a", "m").alias("label")), "step")
        rounds.append(step)
        moved = renamed(renamed(left, step, "a").select(F.col("to").alias("a"), "b"), step, "b").select("a", F.col("to").alias("b"))
        left = stash(moved.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "links")
    total: DataFrame | None = None
    for step in rounds:
        if total is None:
            total = step
            continue
        moved = total.join(step.select(F.col("cid").alias("label"), F.col("label").alias("to")), "label", "left").select("cid", F.coalesce("to", "label").alias("label"))
        total = moved.unionByName(step.join(total.select("cid"), "cid", "left_anti"))
    if total is None:
        return links.sparkSession.createDataFrame([], "cid long, label long")
    return stash(total, "labels")


def renamed(links: DataFrame, labels: DataFrame, side: str) -> DataFrame:
    names = labels.select(F.col("cid").alias(side), F.col("label").alias("_to"))
    return links.join(names, side, "left").select("*", F.coalesce("_to", side).alias("to"))


# --- all links --------------------------------------------------------------------------------


GROUP, GROUP_SHINGLES = 256, 1 << 20  # classes and shingles that are compared in memory, about


def compared_groups(members: DataFrame, sets: DataFrame) -> DataFrame:
    """(group, side, cid, n, copies, shingles): every two classes of a component that can be linked meet
    in exactly one group, on one side (0) or on two (0 and 1).

    A small component is one group.  The classes of a large one are dealt to blocks by band and hash;
    two blocks of a band, or of a band and the next, are a group, so no group outgrows a task.
    """
    band = F.floor(F.log(F.col("n").cast("double")) / F.lit(float(np.log(4 / 3))) + 1e-9).cast("int")
    rows = members.withColumn("_band", band)
    cells = rows.groupBy("label", "_band").agg(F.count("*").alias("c"), F.sum("n").alias("s"))
    blocks = F.ceil(F.greatest(F.col("c") / GROUP, F.col("s") / GROUP_SHINGLES)).cast("int")
    plan = cells.groupBy("label").agg(
        F.map_from_entries(F.collect_list(F.struct("_band", blocks))).alias("_blocks"),
        ((F.sum("c") <= GROUP) & (F.sum("s") <= GROUP_SHINGLES)).alias("_small"),
    )
    rows = rows.join(plan, "label")
    of = lambda b: F.coalesce(F.try_element_at("_blocks", b), F.lit(0))
    here, up, down = F.col("_band"), F.col("_band") + 1, F.col("_band") - 1
    own = F.pmod(F.xxhash64("cid", F.lit(5)), F.greatest(of(here), F.lit(1))).cast("int")
    upto = lambda k: F.when(k > 0, F.sequence(F.lit(0), k - 1)).otherwise(F.array().cast("array<int>"))
    name = lambda b1, j1, b2, j2: F.xxhash64("label", b1, j1, b2, j2)
    at = lambda g, side: F.struct(g.alias("group"), side.cast("int").alias("side"))
    same = F.transform(upto(of(here)), lambda j: at(name(here, F.least(j, own), here, F.greatest(j, own)), (j < own).cast("int")))
    above = F.transform(upto(of(up)), lambda j: at(name(here, own, up, j), F.lit(0)))
    below = F.transform(upto(of(down)), lambda j: at(name(down, j, here, own), F.lit(1)))
    places = F.when(F.col("_small"), F.array(at(F.col("label"), F.lit(0)))).otherwise(F.concat(same, above, below))
    return rows.select("cid", "n", "copies", F.explode(places).alias("_at")).select("cid", "n", "copies", "_at.*").join(sets, "cid")


COUNT, TREE, PAIR = 0, 1, 2  # kinds of rows of compare()


def compare(groups: DataFrame, kinds: tuple[int, ...]) -> DataFrame:
    """(kind, a, b, v) from all links of the groups, found by whole sets.  COUNT: with how many documents
    of the group class `a` is linked; TREE: a spanning forest of the links; PAIR: every link and its
    number of common shingles.  Without PAIR there are about as many rows as classes."""

    def both_sizes(sets: list[np.ndarray], wanted: np.ndarray) -> np.ndarray:
        m = len(sets)
        out = np.zeros((m, m), np.int64)
        if m <= 16:
            for i, j in zip(*np.nonzero(np.triu(wanted | wanted.T, 1)), strict=True):
                out[i, j] = out[j, i] = len(np.intersect1d(sets[i], sets[j], assume_unique=True))
            return out
        every = np.concatenate(sets)
        owner = np.repeat(np.arange(m), list(map(len, sets)))
        shingle = np.unique(every, return_inverse=True)[1]
        order = np.argsort(shingle, kind="stable")
        shingle, owner = shingle[order], owner[order]
        width = 4096
        for first in range(0, int(shingle[-1]) + 1, width):
            lo, hi = np.searchsorted(shingle, (first, first + width))
            x = np.zeros((m, width), np.float32)
            x[owner[lo:hi], shingle[lo:hi] - first] = 1
            out += (x @ x.T).astype(np.int64)
        return out

    def of_group(t: pa.Table) -> list[np.ndarray]:
        side, cid, n, copies = (t.column(c).to_numpy() for c in ("side", "cid", "n", "copies"))
        if len(cid) < 2:
            return [np.zeros(0, np.int64)] * 4
        sets = [_back(x) for x in t.column("shingles")]
        two = side.any()
        wanted = (side[:, None] == 0) & (side[None, :] == 1) if two else np.triu(np.ones((len(n), len(n)), bool), 1)
        wanted &= OF * np.minimum(n[:, None], n) >= ABOVE * np.maximum(n[:, None], n)
        common = both_sizes(sets, wanted)
        linked = wanted & (OF * common >= ABOVE * (n[:, None] + n - common))
        out: list[tuple[int, np.ndarray, np.ndarray, np.ndarray]] = []
        if PAIR in kinds:
            i, j = np.nonzero(linked)
            out.append((PAIR, np.minimum(cid[i], cid[j]), np.maximum(cid[i], cid[j]), common[i, j]))
        linked |= linked.T
        if COUNT in kinds:
            links = linked @ copies
            out.append((COUNT, cid[links > 0], cid[links > 0], links[links > 0]))
        if TREE in kinds:
            i, j = spanning_forest(len(cid), lambda i, others: others[linked[i, others]])
            out.append((TREE, cid[i], cid[j], np.zeros(len(i), np.int64)))
        return [np.concatenate([np.full(len(x[1]), x[0]) for x in out]), *[np.concatenate([x[k] for x in out]) for k in (1, 2, 3)]]

    names = ["kind", "a", "b", "v"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _whole_groups(batches):
            ids = t.column("group").to_numpy()
            cuts = np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1], [True]]))
            got = [of_group(t.slice(lo, hi - lo)) for lo, hi in zip(cuts[:-1], cuts[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).astype(np.int64)) for x in zip(*got, strict=True)], names=names)

    rows = groups.select("group", "side", "cid", "n", "copies", "shingles").repartition("group").sortWithinPartitions("group")
    return rows.mapInArrow(run, ", ".join(f"{c} long" for c in names))


# --- the operator -------------------------------------------------------------------------------


class Classes(NamedTuple):
    """What the join finds: documents (_key, n, cid); classes (cid, class_id, copies, n); the component
    of each linked class (cid, label); what compare() says of their links."""

    docs: DataFrame
    classes: DataFrame
    labels: DataFrame
    links: DataFrame


def classes_of(df: DataFrame, key: str, text: str, kinds: tuple[int, ...]) -> Classes:
    spark = df.sparkSession
    df = df.select(F.col(key).alias("_id"), F.col(text).alias("_body"))
    bounded_batches(spark)
    rows = stash(scan(df, "_id", "_body"), "sets")
    counts = np.zeros((SLICES, (1 << CELL_BITS) // SLICES), np.uint32)
    for at, x in gather_cells(rows.where("slice is not null"), SLICES, np.uint32, np.add):
        counts[at] = x
    counts = counts.ravel()
    levels = np.minimum(4 * np.log2(counts + 1.0), 255).astype(np.uint8)
    docs = rows.where("slice is null").select("_key", "n", "cid", "bits")
    starts = band_starts()
    sizes = docs.where("n > 0").groupBy(F.floor(F.log(F.col("n")) / float(np.log(4 / 3))).cast("int").alias("k")).agg(F.count("*").alias("c")).collect()
    shapes = allocate(counts, {min(max(0, r["k"]), len(starts) - 2): r["c"] for r in sizes})
    found = stash(find_runs(index_blocks(df, "_body", levels, shapes, buckets_for(df, 5 << 20))), "runs")
    release(spark)
    runs = found.groupBy("run").agg(F.first("members").alias("members"))
    bits = docs.where("n > 0").groupBy("cid").agg(F.first("n").alias("n"), F.first("bits").alias("bits"))
    near = components(stash(propose(runs, bits).distinct(), "proposals"))
    release(spark)
    classes = stash(docs.where("n > 0").groupBy("cid").agg(F.min("_key").alias("class_id"), F.count("*").alias("copies"), F.first("n").alias("n")), "classes")
    members = classes.join(near, "cid")
    sets = sets_of(df, "_body", wanted_filter(near.select("cid")))
    links = stash(compare(compared_groups(members, sets), (*kinds, TREE)), "links")
    release(spark)
    labels = components(links.where(F.col("kind") == TREE).select("a", "b"))
    release(spark)
    return Classes(docs.select("_key", "n", "cid"), classes, labels, links)


def near_duplicates(df: DataFrame, key: str = "doc_id", text: str = "text", count_links: bool = True) -> DataFrame:
    """(key, n_shingles, component_id, class_id, n_links) of every row: `class_id` is the smallest key
    with the same set, `n_links` the number of other rows that the row is linked with."""
    found = classes_of(df, key, text, (COUNT,) * count_links)
    named = found.classes.join(found.labels, "cid", "left").withColumn("_class", F.coalesce("label", "cid"))
    least = named.groupBy("_class").agg(F.min("class_id").alias("component_id"))
    table_ = named.join(least, "_class").select("cid", "class_id", "component_id", "copies")
    if count_links:
        links = found.links.where(F.col("kind") == COUNT).groupBy(F.col("a").alias("cid")).agg(F.sum("v").alias("links"))
        table_ = table_.join(links, "cid", "left").withColumn("copies", F.col("copies") + F.coalesce("links", F.lit(0)))
    table_ = stash(table_.withColumn("n_links", F.col("copies") - 1).select("cid", "class_id", "component_id", "n_links"), "named")
    linked = found.docs.where("n > 0").join(table_, "cid")
    alone = found.docs.where("n = 0").select("*", F.col("_key").alias("class_id"), F.col("_key").alias("component_id"), F.lit(0).cast("long").alias("n_links"))
    out = linked.unionByName(alone).withColumn("n_shingles", F.col("n"))
    added = ("n_shingles", "component_id", "class_id") + ("n_links",) * count_links
    return out.select(F.col("_key").alias(key), *[F.col(c).alias(free(c, [key])) for c in added])


def linked_pairs(df: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(class_a, class_b, similarity): every link between different sets, each set named by the smallest
    key that has it; near_duplicates() has the membership."""
    found = classes_of(df, key, text, (PAIR,))
    side = lambda x: found.classes.select(F.col("cid").alias(x), F.col("class_id").alias(f"_{x}"), F.col("n").alias(f"n_{x}"))
    met = found.links.where(F.col("kind") == PAIR).join(side("a"), "a").join(side("b"), "b")
    return met.select(F.least("_a", "_b").alias("class_a"), F.greatest("_a", "_b").alias("class_b"), (F.col("v") / (F.col("n_a") + F.col("n_b") - F.col("v"))).alias("similarity"))


def op3_partition_pigeonhole_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))
