"""Declared shapes of the tables that operators hand to each other."""

from __future__ import annotations

from pyspark.sql import DataFrame

EDGE = ("graph_id", "user_id", "value_id")
FRIEND = ("u", "v")
RATES = ("graph_id", "lr", "cr")
HAMMING = ("graph_id", "n_common", "n_pairs", "h", "m", "hr")
QUOTA = ("graph_id", "q", "share")
TRANS = ("node", "graph_id", "next", "p")
WALK = ("walk_id", "words")
VECTOR = ("word", "vec")
RANKED = ("target", "value_id", "cos", "rank")


def require(df: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """`df` itself, or an error before any job runs."""
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing} in {df.columns}")
    return df
