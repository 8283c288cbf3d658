"""Where graphs and routes are kept: bucketed tables for co-located joins, versioned snapshots."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def save_bucketed(frame: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """A table bucketed and sorted by ``key``: later joins on it shuffle neither side.

    Keep one copy by src for left recursion and one by dst for right recursion.
    """
    frame.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
    return frame.sparkSession.table(name)


def write_snapshot(frame: DataFrame, folder: str, version: int) -> str:
    """One version of a result; writing a version again replaces it, so batches may be repeated."""
    path = f"{folder}/version={version}"
    frame.write.mode("overwrite").parquet(path)
    return path


def read_snapshot(spark: SparkSession, folder: str, version: int | None = None) -> DataFrame:
    """A stated version, or the latest complete one; partition pruning reads only that."""
    whole = spark.read.parquet(folder)
    if version is None:
        version = whole.selectExpr("max(version)").first()[0]
    return whole.where(f"version = {version}").drop("version")
