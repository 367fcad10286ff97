"""Edge files and sinks: delimited text, JSON lines, bucketed tables, trees and statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PAIR_SCHEMA = "a bigint, b bigint"


def read_edges(spark: SparkSession, path: str, kind: str = "csv", separator: str = ",") -> DataFrame:
    """Pairs from csv, tsv, json (fields a, b) or parquet; the schema is given, never inferred."""
    if kind in ("csv", "tsv"):
        return spark.read.schema(PAIR_SCHEMA).option("sep", "\t" if kind == "tsv" else separator).option("mode", "FAILFAST").csv(path)
    if kind == "json":
        return spark.read.schema(PAIR_SCHEMA).option("mode", "FAILFAST").json(path)
    return spark.read.schema(PAIR_SCHEMA).parquet(path)


def write_adjacency(adjacency: DataFrame, name: str, buckets: int, path: str | None = None) -> None:
    """A table bucketed by vertex and sorted in the bucket, so that a search joins it without an exchange and skips row groups."""
    rows = adjacency.repartition(buckets, "src").write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").format("parquet")
    (rows.option("path", path) if path else rows).saveAsTable(name)


def write_tree(tree: DataFrame, path: str) -> None:
    """A tree as Parquet, a folder per level."""
    tree.repartition("level", F.pmod(F.xxhash64("vertex"), F.lit(16))).write.mode("overwrite").partitionBy("level").parquet(path)


def read_tree(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select("vertex", F.col("level").cast("int").alias("level"), "parent")
