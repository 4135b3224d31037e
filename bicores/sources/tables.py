"""Scans of the given tables and of edge files; sinks of profiles and traces."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """Parquet scan of the named columns only."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def edge_file(spark: SparkSession, path: str, format: str = "csv", sep: str = " ", comment: str = "%", schema: str = "u long, v long") -> DataFrame:
    """Edge list from text with comment lines, or from JSON lines, ORC or Parquet."""
    reader = spark.read.schema(schema)
    return reader.csv(path, sep=sep, comment=comment) if format == "csv" else reader.format(format).load(path)


def write_profiles(profiles: DataFrame, path: str) -> None:
    """(side, id, alpha, beta) as Parquet, a folder a side, sorted by id so that lookups skip row groups."""
    profiles.repartition("side", "id").sortWithinPartitions("side", "id", "alpha").write.mode("overwrite").partitionBy("side").parquet(path)


def write_profile_table(profiles: DataFrame, name: str, buckets: int = 16) -> None:
    """The same as a table bucketed by id, for joins without a shuffle."""
    profiles.write.mode("overwrite").bucketBy(buckets, "id").sortBy("id").saveAsTable(name)


def append_trace(trace: DataFrame, path: str) -> None:
    trace.repartition("round").write.mode("append").partitionBy("round").parquet(path)


def profile_view(profiles: DataFrame, name: str = "profiles") -> None:
    """Catalog entry for SQL users."""
    profiles.createOrReplaceTempView(name)


def core_members(spark: SparkSession, a: int, b: int, view: str = "profiles") -> DataFrame:
    """U members of core(a, b) by a parameterised query on the view."""
    return spark.sql(f"SELECT id FROM {view} WHERE side = 'U' AND alpha = :a AND beta >= :b", args={"a": a, "b": b}).select(F.col("id"))
