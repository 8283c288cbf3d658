"""The message ledger: what every round joined, shipped and kept.

``joined``: candidate facts produced by the round's join.  ``shipped``: those that
are strictly better than the receiver's best at the start of the round, before
candidates of the same round are combined; the messages of the experiments.
``kept``: facts that became the new best.  Round 1 counts the links themselves.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "plan string, round int, joined bigint, shipped bigint, kept bigint, bytes bigint"


@dataclass
class Ledger:
    plan: str
    rows: list[tuple[int, int, int, int, int]] = field(default_factory=list)
    #: Result facts returned to their askers, one message each.
    results: int = 0
    links: int = 0
    #: Where asked for, shipped facts by a column.
    tally: DataFrame | None = None

    def add(self, number: int, joined: int, shipped: int, kept: int, size: int = 0) -> None:
        self.rows.append((number, joined, shipped, kept, size))

    @property
    def rounds(self) -> int:
        return sum(1 for r in self.rows if r[3])

    def total(self, column: str, first: int = 2) -> int:
        at = ("round", "joined", "shipped", "kept", "bytes").index(column)
        return sum(r[at] for r in self.rows if r[0] >= first)

    @property
    def messages(self) -> int:
        """Facts shipped after the links, and results returned."""
        return self.total("shipped") + self.results

    def per_vertex(self, vertices: int) -> float:
        return self.messages / max(vertices, 1)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(self.plan, *r) for r in self.rows], SCHEMA)


def crossover(points: list[tuple[int, float]], level: float) -> float | None:
    """Where a rising line given by points first reaches ``level``, by straight interpolation."""
    for (x0, y0), (x1, y1) in zip(points, points[1:], strict=False):
        if y0 < level <= y1:
            return x0 + (level - y0) * (x1 - x0) / (y1 - y0)
    return None
