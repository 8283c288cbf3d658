"""Structured overlay: a hash ring with power-of-two fingers, greedy lookups, ownership and re-mapping."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netrecur.plans.storage import materialize
from netrecur.sources.graphs import RING_BITS

RING = 1 << RING_BITS


def owner_of(keys: DataFrame, ring: DataFrame) -> DataFrame:
    """``keys`` (key, ...) with ``owner``: the vertex at the key's place or the next one clockwise.

    Ring and keys are merged by position and a running minimum looks ahead, slice by
    slice of the ring; a slice without a vertex takes the first vertex of a later one.
    """
    slices = 64
    width = RING // slices
    marks = ring.select(F.col("position").alias("at"), F.struct("position", "id").alias("vertex"), F.lit(None).cast("bigint").alias("key"))
    asked = keys.select("key").distinct().select((F.col("key") % RING).alias("at"), F.lit(None).cast(marks.schema["vertex"].dataType).alias("vertex"), "key")
    both = marks.unionByName(asked).withColumn("slice", F.floor(F.col("at") / width))
    ahead = Window.partitionBy("slice").orderBy("at").rangeBetween(Window.currentRow, Window.unboundedFollowing)
    near = both.withColumn("next", F.min("vertex").over(ahead)).where("key is not null")
    first = marks.groupBy(F.floor(F.col("at") / width).alias("s")).agg(F.min("vertex").alias("first"))
    # At most one row per slice: a fixed bound.
    firsts = F.broadcast(first.agg(F.array_sort(F.collect_list(F.struct("s", "first"))).alias("firsts")))
    with_later = near.join(firsts)
    later = F.filter("firsts", lambda f: f["s"] > F.col("slice"))
    pick = F.coalesce(F.col("next"), F.when(F.size(later) > 0, later[0]["first"]), F.col("firsts")[0]["first"])
    found = with_later.select("key", pick["id"].alias("owner"))
    return keys.join(found, "key")


def fingers(ring: DataFrame) -> DataFrame:
    """(src, dst, dst_position): successor and owners of the places 2^j further on."""
    places = ring.select("id", "position", F.explode(F.array(*[F.lit(1 << j) for j in range(RING_BITS)])).alias("step"))
    asked = places.select("id", ((F.col("position") + F.col("step")) % RING).cast("bigint").alias("key"))
    found = owner_of(asked, ring).where("id != owner").select(F.col("id").alias("src"), F.col("owner").alias("dst")).distinct()
    return found.join(ring.select(F.col("id").alias("dst"), F.col("position").alias("dst_position")), "dst").select("src", "dst", "dst_position")


def clockwise(start: Column, end: Column) -> Column:
    return F.pmod(end - start, F.lit(RING))


def ring_lookup(ring: DataFrame, links: DataFrame, asked: DataFrame) -> DataFrame:
    """Greedy lookups: ``asked`` (start, key) to start, key, owner, hops.

    Each step takes the finger nearest to the key without passing its owner.
    """
    owned = owner_of(asked.select("start", "key"), ring)
    places = ring.select(F.col("id").alias("o_id"), F.col("position").alias("goal"))
    walk = owned.join(places, F.col("owner") == F.col("o_id")).select("start", "key", "owner", "goal", F.col("start").alias("at"), F.lit(0).cast("bigint").alias("hops"))
    done, walk = materialize(walk.where("at = owner")), materialize(walk.where("at != owner"))
    table = materialize(links)
    at_place = ring.select(F.col("id").alias("at"), F.col("position").alias("here"))
    while walk.head(1):
        options = walk.join(at_place, "at").join(table, F.col("at") == F.col("src"))
        valid = options.where(clockwise(F.col("here"), F.col("dst_position")) <= clockwise(F.col("here"), F.col("goal")))
        left = clockwise(F.col("dst_position"), F.col("goal"))
        moved = valid.groupBy("start", "key", "owner", "goal", "hops").agg(F.min_by("dst", left).alias("at"))
        moved = materialize(moved.select("start", "key", "owner", "goal", "at", (F.col("hops") + 1).alias("hops")))
        done = done.unionByName(moved.where("at = owner"))
        walk = moved.where("at != owner")
    return done.select("start", "key", "owner", "hops")


def rebalance(before: DataFrame, after: DataFrame, keys: DataFrame) -> DataFrame:
    """Keys whose owner changes between two rings: key, old, new."""
    old = owner_of(keys.select("key").distinct(), before).withColumnRenamed("owner", "old")
    new = owner_of(keys.select("key").distinct(), after).withColumnRenamed("owner", "new")
    return old.join(new, "key").where("old != new").select("key", "old", "new")


def survivors(frame: DataFrame, percent: int, column: str = "id") -> DataFrame:
    """Rows whose vertex has not failed, by the fixed churn rule."""
    return frame.where(~(F.col(column) * 31 % 100 < percent))
