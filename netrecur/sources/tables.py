"""Given tables, read with explicit column lists so that scans stay narrow."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    frame = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return frame.select(*columns) if columns else frame


def cents(amount: Column) -> Column:
    """Exact integer cents of a DOUBLE amount."""
    return F.round(amount * 100).cast("bigint")
