"""What the operators of this subpackage share: words, hashes, sizes and the shared folder.

A word is a maximal run of characters other than space and 0x09-0x0D.  Words are found and hashed
on the UTF-8 bytes of whole Arrow batches with numpy, without a Python object for any of them.
"""

from __future__ import annotations

import atexit
import gc
import math
import tempfile
import uuid
from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SPACE = r"[\x20\x09-\x0D]+"
U64 = np.uint64
_made: list[tuple[SparkSession, str]] = []


def bounded_batches(spark: SparkSession) -> None:
    """Arrow batches of at most 500 rows and 16 MB: the same for all operators, since plans built one
    after the other share the session's settings."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "500")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(16 << 20))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one only in local mode without one (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = tempfile.mkdtemp(prefix="leakscope-")
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


def stash(df: DataFrame, name: str) -> DataFrame:
    """Write `df` to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/leakscope-{uuid.uuid4().hex}/{name}"
    df.write.option("compression", "zstd").parquet(path)
    _made.append((spark, path.rpartition("/")[0]))
    return spark.read.schema(df.schema).parquet(path)


def drop_stashes() -> None:
    """Delete every table that stash() wrote; also runs when the driver ends."""
    while _made:
        spark, path = _made.pop()
        try:
            jvm = spark.sparkContext._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
        except Exception:  # the session may be gone already
            return


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files and broadcasts of finished steps now, not at some later collection."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


atexit.register(drop_stashes)


def input_bytes(df: DataFrame) -> int:
    """Size of the scanned input as the optimiser knows it, to derive how many buckets are needed; 0 where
    it knows none (rows that came from the driver)."""
    known = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return known if known < 1 << 60 else 0


def buckets_for(df: DataFrame, bytes_each: int = 4 << 20, least: int = 16) -> int:
    """Buckets in proportion to the input, so that none outgrows a task."""
    return int(min(max(least, input_bytes(df) // bytes_each), 1 << 22))


def free(name: str, taken: list[str], prefix: str = "_") -> str:
    """The name for a column beside the columns `taken`: `prefix` goes before it until it is free."""
    have = {c.lower() for c in taken}
    while name.lower() in have:
        name = prefix + name
    return name


def held_apart(df: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """`df` with its columns under names that no operator uses, and these names by the columns' own."""
    names = {c: f"_k{i}" for i, c in enumerate(df.columns)}
    return df.select(*[F.col(f"`{c}`").alias(k) for c, k in names.items()]), names


def text_or_empty(c: str = "text") -> Column:
    return F.coalesce(F.col(c), F.lit(""))


def row_key(*cols: str) -> Column:
    """A hash over nullable columns, the same for repeated rows."""
    return F.xxhash64(*[F.coalesce(F.col(c).cast("string"), F.lit("\0")) for c in cols])


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift and multiply, twice)."""
    x = x ^ (x >> U64(31))
    x = x * U64(0x9E3779B97F4A7C15)
    x = x ^ (x >> U64(29))
    x = x * U64(0xD6E8FEB86659FD93)
    return x ^ (x >> U64(32))


def sum_by_owner(values: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Sums of consecutive slices; empty slices give 0."""
    total = np.concatenate([[0], np.cumsum(values, dtype=np.float64 if values.dtype.kind == "f" else np.int64)])
    return total[starts[1:]] - total[starts[:-1]]


class Part(NamedTuple):
    """Some rows' texts: `data` are their bytes, row i has data[offsets[i]:offsets[i + 1]]."""

    first: int
    data: np.ndarray
    offsets: np.ndarray


def text_parts(column: pa.Array, most: int = 1 << 19) -> Iterator[Part]:
    """Cut a column of texts into parts of about `most` bytes; one row is never cut, null is empty."""
    raw = pc.fill_null(column.cast(pa.large_binary()), b"")
    n = len(raw)
    if n == 0:
        return
    offsets = np.frombuffer(raw.buffers()[1], np.int64)[raw.offset : raw.offset + n + 1]
    body = raw.buffers()[2]
    data = np.frombuffer(body, np.uint8) if body is not None else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, side="right")) - 1)
        yield Part(i, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
        i = j


class Words(NamedTuple):
    """Hash, first byte and end of each word; the words of row i are those in [first[i], first[i + 1])."""

    hashes: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    @property
    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)


IS_SPACE = np.zeros(256, bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
_BYTE_VALUE = mix(np.arange(1, 257, dtype=U64) * U64(0xA0761D6478BD642F))
_FOLDED_VALUE = _BYTE_VALUE[FOLD]
_BASE = 0x9E3779B97F4A7C15 | 1
_powers: list[np.ndarray] = []


def _power_tables(n: int) -> list[np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        size = max(n, 1 << 20)
        _powers[:] = []
        for b in (_BASE, pow(_BASE, -1, 1 << 64)):
            p = np.full(size, b, U64)
            p[0] = 1
            _powers.append(np.multiply.accumulate(p))
    return _powers


def word_bounds(part: Part) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first bytes, ends, first word of each row) of the words of a part; no word crosses a row's end."""
    data, offsets = part.data, part.offsets
    n = len(data)
    if n == 0:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offsets), np.int64)
    inside = ~IS_SPACE[data]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    edges = offsets[(offsets > 0) & (offsets < n)]
    begins[edges] |= inside[edges]
    stops = np.zeros(n, bool)
    stops[:-1] = inside[:-1] & (~inside[1:] | begins[1:])
    stops[-1] = inside[-1]
    starts = np.flatnonzero(begins)
    return starts, np.flatnonzero(stops) + 1, np.searchsorted(starts, offsets)


def find_words(part: Part, fold: bool = True) -> Words:
    """The words of a part; with `fold`, A-Z count as a-z.

    The hash of a word is a polynomial over its bytes modulo 2^64 with mixed byte values, taken
    from prefix sums and the inverse powers, then mixed with the word's length.
    """
    data = part.data
    starts, ends, first = word_bounds(part)
    n = len(data)
    if n == 0:
        return Words(np.zeros(0, U64), starts, ends, first)
    power, inverse = _power_tables(n)
    sums = np.zeros(n + 1, U64)
    np.cumsum((_FOLDED_VALUE if fold else _BYTE_VALUE)[data] * power[:n], out=sums[1:])
    hashes = mix((sums[ends] - sums[starts]) * inverse[starts] + (ends - starts).astype(U64) * U64(0x8CB92BA72F3D8DD7))
    return Words(hashes, starts, ends, first)


def hash_word(word: str, fold: bool = True) -> int:
    """The hash that find_words() gives this word."""
    b = np.frombuffer(word.encode(), np.uint8)
    return int(find_words(Part(0, b, np.array([0, len(b)])), fold).hashes[0])


_STEP = [U64(x) for x in (0x9E6C63D0676A9A99, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD1B54A32D192ED03, 0xAEF17502108EF2D9, 0xDB4F0B9175AE2165, 0x8A91A6D40BF42041, 0xBF58476D1CE4E5B9)]


def windows(w: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of `size` (8 at most) words inside a row, and the index of their first words."""
    n = len(w.hashes) - size + 1
    if n <= 0:
        return np.zeros(0, U64), np.zeros(0, np.int64)
    total = np.zeros(n, U64)
    for k in range(size):
        total += w.hashes[k : k + n] * _STEP[k]
    row_end = np.repeat(w.first[1:], w.counts)[:n]
    at = np.flatnonzero(np.arange(n) + size <= row_end)
    return mix(total[at]), at


def tree_width(df: DataFrame, bytes_each: int = 64 << 20) -> int:
    """Groups of tasks whose tables meet before they all do: the root of the number of tasks."""
    return max(1, math.isqrt(max(0, input_bytes(df)) // bytes_each))


def merged_by_tree(df: DataFrame, by: str, parts: int, merge: Callable, schema: str) -> DataFrame:
    """Rows of `df` combined by `merge` (an Arrow iterator that returns its own kind of rows): first among
    groups of tasks, then over all, so that no task gets something from every task."""
    width = tree_width(df)
    if width > 1:
        via = F.pmod(F.spark_partition_id(), F.lit(width)).alias("_via")
        df = df.select("*", via).repartition(parts * width, by, "_via").drop("_via").mapInArrow(merge, schema)
    return df.repartition(parts, by).mapInArrow(merge, schema)


def gather_cells(df: DataFrame, slices: int, dtype: type, combine: Callable) -> list[tuple[int, np.ndarray]]:
    """Combine compressed slices (slice, cells) of a table of fixed size by streaming, and fetch the table."""

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        unpack = zstandard.ZstdDecompressor()
        for batch in batches:
            for at, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                cells = np.frombuffer(unpack.decompress(raw.as_py()), dtype)
                held[at] = combine(held[at], cells) if at in held else cells
        pack = zstandard.ZstdCompressor(level=1)
        for at, x in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([pack.compress(x.tobytes())], pa.binary())], names=["slice", "cells"])

    rows = merged_by_tree(df.select("slice", "cells"), "slice", slices, merge, "slice int, cells binary").collect()
    unpack = zstandard.ZstdDecompressor()
    return [(r["slice"], np.frombuffer(unpack.decompress(bytes(r["cells"])), dtype)) for r in rows]
