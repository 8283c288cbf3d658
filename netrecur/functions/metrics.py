"""Path metrics: what a link contributes, how contributions combine, which value is better."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class NotMonotone(ValueError):
    """Selection was asked for with a metric for which pruning can lose the answer."""


@dataclass(frozen=True)
class Metric:
    """``init`` makes a link's value of its columns; ``combine`` joins the values of two path parts."""

    name: str
    init: Callable[[], Column]
    combine: Callable[[Column, Column], Column]
    better: str = "min"
    monotone: bool = True
    inflationary: bool = True
    #: Column of the vertex frame that is added per vertex, if any.
    load: str | None = None
    #: Loads of the two end vertices do not count.
    inner: bool = False
    #: The answer is the mean over the links.
    mean: bool = False

    @staticmethod
    def sum(column: str = "cost") -> Metric:
        return Metric(f"sum({column})", lambda: F.col(column).cast("bigint"), lambda a, b: a + b)

    @staticmethod
    def hops() -> Metric:
        return Metric("hops", lambda: F.lit(1).cast("bigint"), lambda a, b: a + b)

    @staticmethod
    def bottleneck(column: str = "bandwidth") -> Metric:
        return Metric(f"bottleneck({column})", lambda: F.col(column).cast("bigint"), F.least, better="max", inflationary=False)

    @staticmethod
    def average(column: str = "cost", better: str = "min") -> Metric:
        return Metric(f"average({column})", lambda: F.col(column).cast("bigint"), lambda a, b: a + b, better, monotone=False, inflationary=False, mean=True)

    @staticmethod
    def vertex_load(column: str = "load", ends: str = "both") -> Metric:
        """Sum of the loads of all vertices of the path; ``ends`` inner leaves out the first and the last."""
        return Metric(f"load({column})", lambda: F.col("__load"), lambda a, b: a + b, load=column, inner=ends == "inner")

    def require(self, selection: bool, max_hops: int | None, bounded: bool) -> None:
        if selection and not self.monotone:
            raise NotMonotone(f"{self.name}: a prefix that loses may still belong to the best path")
        if not self.monotone and max_hops is None:
            raise ValueError(f"{self.name} needs max_hops")

    def better_than(self, a: Column, b: Column) -> Column:
        return a < b if self.better == "min" else a > b

    def signed(self, value: Column) -> Column:
        """A form in which less is better."""
        return value if self.better == "min" else -value

    def weighted(self, edges: DataFrame, vertices: DataFrame | None) -> DataFrame:
        """``edges`` as (src, dst, w, ...): w is the link's value; loads count the source end of each link."""
        if self.load:
            loads = vertices.select(F.col("id").alias("src"), F.col(self.load).cast("bigint").alias("__load"))
            edges = edges.join(loads, "src")
        return edges.withColumn("w", self.init())
