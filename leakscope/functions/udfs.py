"""Python functions for what a user may want outside the native operators; all work on Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@pandas_udf(T.DoubleType())  # type: ignore[call-overload]
def cosine_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    x, y = np.stack(a.to_numpy()).astype(float), np.stack(b.to_numpy()).astype(float)
    n = np.linalg.norm(x, axis=1) * np.linalg.norm(y, axis=1)
    return pd.Series(np.where(n > 0, (x * y).sum(axis=1) / np.where(n > 0, n, 1), np.nan))


@pandas_udf(T.DoubleType())  # type: ignore[call-overload]
def auc_udaf(score: pd.Series, label: pd.Series) -> float:
    """Area under the ROC curve of one group."""
    r = score.rank()
    p, n = float(label.sum()), float(len(label))
    return float("nan") if p in (0.0, n) else (r[label == 1].sum() - p * (p + 1) / 2) / (p * (n - p))


@udtf(returnType=T.StructType([T.StructField("center", T.StringType()), T.StructField("context", T.StringType())]))
class context_windows:  # noqa: N801
    """One row for each word and each word at most `w` places away."""

    def eval(self, words: list, w: int) -> Iterator[tuple]:
        for i, c in enumerate(words or []):
            for j in range(max(0, i - w), min(len(words), i + w + 1)):
                if j != i:
                    yield c, words[j]
