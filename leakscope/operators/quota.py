"""Quotas of the selected graphs: lengths of their measure vectors under the vectors' own covariance."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leakscope.functions.vectors import mahalanobis3


def quota(selected: DataFrame, components: tuple[str, str, str] = ("lr", "cr", "1-hr"), kind: str = "mahalanobis") -> DataFrame:
    """(graph_id, q, share) from (graph_id, lr, cr, hr ...).

    `centered` measures from the mean vector; `uniform` gives every graph 1.  The covariance is one
    row, joined by the plan itself; nothing goes through the driver.
    """
    if kind == "uniform":
        got = selected.select("graph_id", F.lit(1.0).alias("q"))
    else:
        get = lambda c: 1 - F.col(c[2:]) if c.startswith("1-") else F.col(c)
        v = selected.select("graph_id", *[get(c).cast("double").alias(n) for c, n in zip(components, "xyz", strict=True)])
        pairs = ("xx", "xy", "xz", "yy", "yz", "zz")
        cov = v.agg(*[F.covar_samp(p[0], p[1]).alias(p) for p in pairs], *[F.avg(n).alias(f"m{n}") for n in "xyz"])
        at = [F.col(n) - F.col(f"m{n}") if kind == "centered" else F.col(n) for n in "xyz"]
        got = v.join(F.broadcast(cov)).select("graph_id", F.coalesce(mahalanobis3(*at, {p: F.col(p) for p in pairs}), F.lit(1.0)).alias("q"))  # one row
    total = got.agg(F.sum("q").alias("t"))
    return got.join(F.broadcast(total)).select("graph_id", "q", (F.col("q") / F.col("t")).alias("share"))  # one row


def with_sensitive(q: DataFrame, sensitive: str, how: str | float = "mean") -> DataFrame:
    """Adds the sensitive graph's own quota: the mean of the others, or a number."""
    own = q.agg((F.avg("q") if how == "mean" else F.lit(float(how))).alias("q")).select(F.lit(sensitive).alias("graph_id"), "q")
    both = q.select("graph_id", "q").unionByName(own)
    return both.join(F.broadcast(both.agg(F.sum("q").alias("t")))).select("graph_id", "q", (F.col("q") / F.col("t")).alias("share"))  # one row
