"""The engine's tables and functions under SQL names."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from leakscope.functions.udfs import context_windows

FUNCTIONS = {
    "jaccard(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS DOUBLE": "size(array_intersect(a, b)) / size(array_union(a, b))",
    "cosine(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)"
    " / sqrt(aggregate(a, 0D, (s, x) -> s + x * x) * aggregate(b, 0D, (s, x) -> s + x * x))",
    "euclid(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))",
}


def register(spark: SparkSession, edge: DataFrame, friend: DataFrame | None = None) -> None:
    edge.createOrReplaceTempView("edge")
    if friend is not None:
        friend.createOrReplaceTempView("friend")
    for head, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("context_windows", context_windows)
