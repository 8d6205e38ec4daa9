"""Sinks: versioned snapshots, partitioned and bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_partitioned(df: DataFrame, path: str, *columns: str, files: int = 1) -> None:
    """Parquet in folders by ``columns``; each folder's rows are spread over ``files`` tasks, so a hot one is not one task."""
    salted = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(files)))
    salted.repartition(*columns, "_salt").drop("_salt").write.mode("overwrite").partitionBy(*columns).parquet(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, *columns: str) -> None:
    """A table whose later joins on ``columns`` need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *columns).sortBy(*columns).saveAsTable(table)


def snapshot(df: DataFrame, path: str, version: int) -> str:
    """One version of a result; a version written again replaces itself alone."""
    at = f"{path}/version={version}"
    df.write.mode("overwrite").parquet(at)
    return at


def latest(spark: SparkSession, path: str) -> DataFrame:
    df = spark.read.parquet(path)
    return df.where(F.col("version") == df.agg(F.max("version")).first()[0]).drop("version")
