"""Hashes that Spark and other SQL engines compute alike: two chained Lehmer steps below 2^31."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MODULUS = 2147483647


def portable_hash(x: Column, seed: int | Column = 0) -> Column:
    """A number in [0, 2^31 - 1) from a non-negative integer; all products stay below 2^53."""
    s = F.lit(seed) if isinstance(seed, int) else seed
    first = (x.cast("long") % MODULUS * 48271 + s) % MODULUS
    return (first * 69621 + 1) % MODULUS


def portable_hash_sql(x: str, seed: int | str = 0) -> str:
    return f"((((({x}) % {MODULUS}) * 48271 + {seed}) % {MODULUS}) * 69621 + 1) % {MODULUS}"


def unit(h: Column) -> Column:
    return h / float(MODULUS)


def hash_sample(df: DataFrame, key: str, fraction: float, seed: int = 0) -> DataFrame:
    """The rows whose key's hash lies below the fraction: the same rows on every run and engine."""
    return df.where(portable_hash(F.col(key), seed) < int(fraction * MODULUS))
