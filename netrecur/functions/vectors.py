"""Path vectors as arrays, built from Column expressions only."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def prepend_link(vertex: Column, path: Column) -> Column:
    return F.concat(F.array(vertex), path)


def append_link(path: Column, vertex: Column) -> Column:
    return F.concat(path, F.array(vertex))


def in_path(path: Column, vertex: Column) -> Column:
    return F.array_contains(path, vertex)


def shown(path: Column) -> Column:
    """The vector as text, vertices joined by ``>``."""
    return F.array_join(F.transform(path, lambda v: v.cast("string")), ">")


def suffixes(path: Column) -> Column:
    """Every suffix of at least two vertices."""
    return F.transform(F.sequence(F.lit(1), F.size(path) - 1), lambda i: F.slice(path, i, F.size(path) - i + 1))


def sub_paths(path: Column) -> Column:
    """Every contiguous part of at least two vertices."""
    starts = F.sequence(F.lit(1), F.size(path) - 1)
    return F.flatten(F.transform(starts, lambda i: F.transform(F.sequence(F.lit(2), F.size(path) - i + 1), lambda n: F.slice(path, i, n))))


def hops_of(path: Column) -> Column:
    """Links of the vector as (position, src, dst) structs."""
    return F.transform(F.sequence(F.lit(1), F.size(path) - 1), lambda i: F.struct(i.alias("pos"), F.element_at(path, i).alias("src"), F.element_at(path, i + 1).alias("dst")))


def register(spark: SparkSession) -> None:
    """SQL forms as SQL functions, which Catalyst expands in line."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION in_path(path ARRAY<BIGINT>, v BIGINT) RETURNS BOOLEAN RETURN array_contains(path, v)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION prepend_link(v BIGINT, path ARRAY<BIGINT>) RETURNS ARRAY<BIGINT> RETURN concat(array(v), path)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION path_suffixes(path ARRAY<BIGINT>) RETURNS ARRAY<ARRAY<BIGINT>> RETURN transform(sequence(1, size(path) - 1), i -> slice(path, i, size(path) - i + 1))")
