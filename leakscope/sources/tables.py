"""Readers and writers of the tables and of interchange files.  All schemas are declared, none inferred."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE_TYPE = T.StructType([T.StructField("graph_id", T.StringType()), T.StructField("user_id", T.LongType()), T.StructField("value_id", T.LongType())])


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table of `sf_dir`; with columns, only these reach the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder all executors share."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        import tempfile

        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")

        root = tempfile.mkdtemp(prefix="leakscope-")
        spark.conf.set("spark.checkpoint.dir", root)
    return f"{root.rstrip('/')}/scratch-{uuid.uuid4().hex}/{name}"


def materialise(df: DataFrame, name: str = "step") -> DataFrame:
    """Write and read back: cuts lineage with files that outlive executors."""
    path = scratch(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_edges_tsv(edge: DataFrame, path: str) -> None:
    edge.select("graph_id", "user_id", "value_id").write.csv(path, sep="\t", mode="overwrite")


def read_edges_tsv(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.csv(path, sep="\t", schema=EDGE_TYPE)


def write_adjacency(edge: DataFrame, path: str) -> None:
    """One line a node: the node, then its sorted neighbours, blank-separated."""
    lines = edge.groupBy("graph_id", "user_id").agg(F.array_sort(F.collect_set("value_id")).alias("v"))
    lines.select("graph_id", F.concat_ws(" ", F.col("user_id"), F.array_join(F.col("v").cast("array<string>"), " ")).alias("line")).write.partitionBy("graph_id").text(path)


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    parts = spark.read.text(path).withColumn("p", F.split("value", " "))
    values = F.slice("p", 2, F.size("p")).cast("array<bigint>")
    return parts.select(F.col("graph_id").cast("string"), F.col("p")[0].cast("long").alias("user_id"), F.explode(values).alias("value_id"))


def write_corpus(walks: DataFrame, path: str, walks_per_file: int = 5000) -> None:
    """Walks as lines of words, so many a file."""
    walks.select(F.array_join("words", " ").alias("value")).write.option("maxRecordsPerFile", walks_per_file).text(path)


def read_corpus(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path).select(F.split("value", " ").alias("words"))


def write_json(df: DataFrame, path: str) -> None:
    df.write.json(path)


def read_json(spark: SparkSession, path: str, schema: T.StructType) -> DataFrame:
    return spark.read.json(path, schema=schema)


def read_profiles_xml(spark: SparkSession, path: str, row_tag: str = "profile", schema: str = "_id long, attribute string, value long") -> DataFrame:
    """Profiles kept as XML, one element a row."""
    return spark.read.format("xml").option("rowTag", row_tag).schema(schema).load(path)


def save_bucketed(edge: DataFrame, name: str, buckets: int = 64, key: str = "user_id") -> DataFrame:
    """A table in the shared folder, bucketed so that later joins on the key need no exchange."""
    edge.write.mode("overwrite").option("path", scratch(edge.sparkSession, name)).bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return edge.sparkSession.table(name)


def save_by_graph(edge: DataFrame, path: str, groups: int = 256) -> None:
    """Partitioned by a hash group of the graph, as many small graphs would make small files."""
    edge.withColumn("graph_group", F.pmod(F.xxhash64("graph_id"), F.lit(groups)).cast("int")).write.mode("overwrite").partitionBy("graph_group").parquet(path)
