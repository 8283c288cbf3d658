"""The loop that evaluates recursive rules semi-naively as a cyclic dataflow.

State and edges stay partitioned by the vertex that holds them, so a round has one
exchange: the candidates, on their way to the vertex that will hold them.  That
exchange is what the ledger counts as messages.  New facts go to a reliable
checkpoint every round, so plans stay flat and no executor's loss sends the loop back.
Where a round replaces no held fact the state is just extended; otherwise, and every
``checkpoint_every`` rounds, it is written anew.

A vertex with more than its share of the links (a hub) would gather its facts and links
in one task.  ``Salts`` spreads its facts by their other key and repeats its links once
per salt; hubs are so few, by definition, that they fit an expression.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from netrecur.plans.ledger import Ledger
from netrecur.plans.storage import loop_settings, materialize, release

#: Edges per partition that a round is planned for.
ROWS_PER_PARTITION = 500_000
#: Links of one vertex from which it may count as a hub.
LEAST_HUB = 10_000
#: Facts per partition up to which the state may be hashed for the look-up, and facts up to which sorting is as good.
HASHED_ROWS, SORTED_ROWS = 1_000_000, 100_000


def partitions_for(frame: DataFrame, rows: int) -> int:
    """Enough partitions for the rows, at least one per core, at most the session's shuffle partitions."""
    spark = frame.sparkSession
    most = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return max(1, min(most, max(spark.sparkContext.defaultParallelism, -(-rows // ROWS_PER_PARTITION))))


@dataclass
class RecursivePlan:
    """One linear or squaring recursion.

    ``base`` are the first facts; ``step(delta, state)`` makes candidates of new facts;
    ``keys`` identify a fact, ``location`` is the key that says where it is held.
    ``rank`` orders facts of one key (least wins; None: only identical keys are
    dropped); ``cost`` is the part of the rank that counts as an improvement for the
    ledger.  ``keep`` is how many facts of a key are held.
    """

    name: str
    base: DataFrame
    step: Callable[[DataFrame, DataFrame], DataFrame]
    keys: list[str]
    location: str | list[str]
    rank: list[Column] | None = None
    cost: Column | None = None
    keep: int = 1
    #: The rank negates the cost.
    largest: bool = False
    #: Bytes of a fact, for the ledger; eight a column if not stated.
    width: Column | None = None
    #: Column by which the ledger also counts shipped facts.
    tally: str | None = None

    @property
    def places(self) -> list[str]:
        return [self.location] if isinstance(self.location, str) else self.location


class Salts:
    """Which vertices are hubs of ``links`` by ``column``, and into how many salts their facts are spread."""

    def __init__(self, links: DataFrame, column: str, rows: int, p: int, least: int | None = None):
        limit = max(LEAST_HUB if least is None else least, -(-2 * rows // p))
        # Fewer than p / 2 vertices can have more than 2 / p of the links.
        found = links.groupBy(column).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > limit).collect() if rows > limit else []
        self.of = {r[column]: min(p, -(-r["n"] // limit) * 2) for r in found}

    def __bool__(self) -> bool:
        return bool(self.of)

    def _count(self, vertex: Column) -> Column:
        pairs = [F.lit(x) for v, n in sorted(self.of.items()) for x in (v, n)]
        return F.coalesce(F.create_map(*pairs)[vertex], F.lit(1))

    def salt(self, vertex: Column, other: Column) -> Column:
        """The salt of a fact that ``vertex`` holds, told by its other key."""
        return F.pmod(F.xxhash64(other), self._count(vertex)).cast("int") if self else F.lit(0)

    def repeated(self, links: DataFrame, column: str, name: str) -> DataFrame:
        """``links`` with a row for every salt of their vertex."""
        return links.withColumn(name, F.explode(F.sequence(F.lit(0), (self._count(F.col(column)) - 1).cast("int"))))


class Diverges(RuntimeError):
    """The loop was still producing facts at its round limit; nothing is cut off silently."""


def _best(frame: DataFrame, plan: RecursivePlan) -> DataFrame:
    """The least fact of every key."""
    rest = [c for c in frame.columns if c not in plan.keys]
    if plan.rank is None:
        return frame.dropDuplicates(plan.keys) if rest else frame.distinct()
    if rest == ["cost"] and len(plan.rank) == 1:  # plain numbers: hash aggregation
        least = F.min(plan.rank[0])
        return frame.groupBy(*plan.keys).agg((-least if plan.largest else least).alias("cost"))
    order = F.struct(*[r.alias(f"r{i}") for i, r in enumerate(plan.rank)], F.struct(*rest).alias("fact"))
    return frame.groupBy(*plan.keys).agg(F.min(order).alias("least")).select(*plan.keys, "least.fact.*")


def _rank_of(plan: RecursivePlan) -> Column:
    return F.struct(*[r.alias(f"r{i}") for i, r in enumerate(plan.rank)])


def settled(frame: DataFrame) -> tuple[DataFrame, int]:
    """The frame on reliable storage, in its partitioning and with a flat plan, and its rows; computed once."""
    cached = frame.persist(StorageLevel.MEMORY_AND_DISK)
    rows = cached.count()
    kept = materialize(cached)
    cached.unpersist()
    return kept, rows


def naive(plan: RecursivePlan, max_rounds: int = 1000) -> DataFrame:
    """Reference: apply the step to everything again until nothing changes."""
    state = materialize(_best(plan.base, plan))
    for _ in range(max_rounds):
        new = materialize(_best(state.unionByName(plan.step(state, state)), plan))
        if not new.exceptAll(state).head(1):
            return new
        state = new
    raise Diverges(plan.name)


def fixpoint(plan: RecursivePlan, max_rounds: int = 10_000, checkpoint_every: int = 6, rows: int | None = None, partitions: int | None = None) -> tuple[DataFrame, Ledger]:
    """All facts of the plan and the ledger of its rounds."""
    spark = plan.base.sparkSession
    ledger = Ledger(plan.name)
    rows = plan.base.count() if rows is None else rows
    p = partitions or partitions_for(plan.base, rows)
    if plan.keep > 1:
        return _fixpoint_many(plan, ledger, p, max_rounds)
    tallies = []
    width = F.lit(8 * len(plan.base.columns)) if plan.width is None else plan.width
    with loop_settings(spark, p):
        place = lambda f: f.repartition(p, *plan.places)
        delta, kept = settled(_best(place(plan.base), plan))
        ledger.links = rows
        ledger.add(1, rows, rows, kept)
        state, number, total = delta, 1, kept
        parts = [delta]
        while kept:
            if number >= max_rounds:
                raise Diverges(f"{plan.name}: still growing after {max_rounds} rounds")
            number += 1
            seen = Observation()
            candidates = place(plan.step(delta, state))
            held = state
            if SORTED_ROWS < total <= p * HASHED_ROWS:
                held = held.hint("shuffle_hash")
            held = held.select(*[F.col(k).alias(f"h_{k}") for k in plan.keys], *([] if plan.rank is None else [_rank_of(plan).alias("h_rank"), plan.cost.alias("h_cost")]))
            on = [F.col(k) == F.col(f"h_{k}") for k in plan.keys]
            if plan.rank is None:
                fresh = candidates.observe(seen, F.count(F.lit(1)).alias("joined")).join(held, on, "left_anti")
                shipped = Observation()
                fresh = fresh.observe(shipped, F.count(F.lit(1)).alias("shipped"), F.coalesce(F.sum(width), F.lit(0)).cast("bigint").alias("bytes"))
                sent = fresh
            else:
                both = candidates.join(held, on, "left")
                cheaper = F.col("h_cost").isNull() | (plan.cost < F.col("h_cost"))
                better = _rank_of(plan) < F.col("h_rank")
                counted = {"shipped": cheaper, "replacing": better}
                size = F.sum(F.when(cheaper, width)).cast("bigint")
                both = both.observe(seen, F.count(F.lit(1)).alias("joined"), F.coalesce(size, F.lit(0)).alias("bytes"), *[F.coalesce(F.sum(F.coalesce(c, F.lit(False)).cast("bigint")), F.lit(0)).alias(k) for k, c in counted.items()])
                sent = both.where(cheaper)
                fresh = both.where(F.col("h_rank").isNull() | better).select(*candidates.columns)
            if plan.tally:
                tallies.append(materialize(sent.groupBy(plan.tally).agg(F.count(F.lit(1)).alias("shipped"))))
            new, kept = settled(_best(fresh, plan))
            counts = dict(seen.get)
            if plan.rank is None:
                counts |= shipped.get
            ledger.add(number, counts["joined"] or 0, counts["shipped"] or 0, kept, counts["bytes"] or 0)
            if not kept:
                break
            total += kept
            if number % checkpoint_every and not counts.get("replacing"):
                # Nothing that was held has been replaced: the state is what it was and the new facts.
                state, delta = state.unionByName(new), new
                parts.append(new)
                continue
            gone = new.select(*[F.col(k).alias(f"n_{k}") for k in plan.keys])
            old = state if plan.rank is None else state.join(gone, [F.col(k) == F.col(f"n_{k}") for k in plan.keys], "left_anti")
            merged = old.unionByName(new)
            state, delta = settled(merged)[0], new
            # What the new state was made of is read by nothing any more; the next round reads the new facts.
            release(*parts)
            parts = [state, new]
    if plan.tally:
        whole = tallies[0] if tallies else plan.base.select(plan.tally).limit(0).withColumn("shipped", F.lit(0).cast("bigint"))
        for some in tallies[1:]:
            whole = whole.unionByName(some)
        ledger.tally = whole.groupBy(plan.tally).agg(F.sum("shipped").alias("shipped"))
    return state, ledger


def _fixpoint_many(plan: RecursivePlan, ledger: Ledger, p: int, max_rounds: int) -> tuple[DataFrame, Ledger]:
    """As ``fixpoint`` with the ``keep`` least facts of every key; facts are identified by their whole rank."""
    spark = plan.base.sparkSession
    order = Window.partitionBy(*plan.keys).orderBy(*plan.rank)
    with loop_settings(spark, p):
        first = plan.base.repartition(p, *plan.places).withColumn("place", F.row_number().over(order)).where(F.col("place") <= plan.keep).drop("place")
        state = materialize(first.withColumn("new", F.lit(True)))
        number, fresh = 1, state.count()
        ledger.add(1, fresh, fresh, fresh)
        while fresh:
            if number >= max_rounds:
                raise Diverges(f"{plan.name}: still growing after {max_rounds} rounds")
            number += 1
            delta = state.where("new").drop("new")
            candidates = plan.step(delta, state.drop("new")).repartition(p, *plan.places)
            joined = candidates.count()
            both = state.withColumn("new", F.lit(False)).unionByName(candidates.withColumn("new", F.lit(True)))
            state = materialize(both.withColumn("place", F.row_number().over(order)).where(F.col("place") <= plan.keep).drop("place"))
            fresh = state.where("new").count()
            ledger.add(number, joined, fresh, fresh)
    return state.drop("new"), ledger
