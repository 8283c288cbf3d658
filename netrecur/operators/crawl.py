"""Recursive crawl of a link graph with partitioned work and per-host rate limits."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netrecur.functions.hashing import scattered
from netrecur.operators.routes import BROADCAST_IDS
from netrecur.plans.storage import materialize


def worker_by_host(host: Column, workers: int) -> Column:
    """Partition by address: hash of the host, modulo the workers."""
    return scattered(host) % workers


def _beyond(fetched: DataFrame, links: DataFrame) -> DataFrame:
    """Distinct pages one step on: along page links, or over the anchors that the fetched pages share with others."""
    if "anchor" in links.columns:
        anchors = fetched.select("page_id").join(links, "page_id").select("anchor").distinct()
        return links.join(anchors, "anchor").select("page_id").distinct()
    return fetched.select(F.col("page_id").alias("src")).join(links.select("src", "dst"), "src").select(F.col("dst").alias("page_id")).distinct()


def crawl(links: DataFrame, pages: DataFrame, seeds: DataFrame, max_depth: int | None = None, per_host_limit: int | None = None, workers: int = 8, worker: DataFrame | None = None, focus: Column | None = None) -> DataFrame:
    """Pages reached from the seeds: page_id, depth (round fetched), worker.

    ``links`` is (src, dst) between pages, or (page_id, anchor), where pages that share an
    anchor are linked without a join of page pairs.  ``pages`` (page_id, host), ``seeds``
    (page_id).  ``per_host_limit`` fetches so many pages of a host per round, the rest wait
    in the frontier, none is lost; once no page is left to be found, the rounds of all that
    wait follow from their place in the host's queue.  ``worker`` (page_id, worker) replaces partition by host.
    ``focus`` keeps only matching pages in the frontier.
    """
    known = pages.select("page_id", "host")
    known = known.join(worker.select("page_id", "worker"), "page_id", "left") if worker is not None else known.withColumn("worker", worker_by_host(F.col("host"), workers))
    known = materialize(known.where(focus) if focus is not None else known)
    frontier = materialize(seeds.select("page_id").distinct().join(known, "page_id"))
    done, depth = None, 0
    while frontier.head(1) and (max_depth is None or depth <= max_depth):
        if per_host_limit is None:
            fetched = frontier
        else:
            order = Window.partitionBy("host").orderBy("page_id")
            ranked = frontier.withColumn("r", F.row_number().over(order))
            found = frontier.select("page_id") if done is None else frontier.select("page_id").unionByName(done.select("page_id"))
            if not _beyond(frontier, links).join(known, "page_id").join(found, "page_id", "left_anti").head(1):
                rest = ranked.select("page_id", (F.lit(depth) + F.floor((F.col("r") - 1) / per_host_limit)).cast("bigint").alias("depth"), "worker")
                rest = rest if max_depth is None else rest.where(F.col("depth") <= max_depth)
                return materialize(rest if done is None else done.unionByName(rest))
            fetched = materialize(ranked.where(F.col("r") <= per_host_limit).drop("r"))
        batch = fetched.select("page_id", F.lit(depth).cast("bigint").alias("depth"), "worker")
        done = materialize(batch if done is None else done.unionByName(batch))
        found = _beyond(fetched, links).join(known, "page_id")
        ahead = found if per_host_limit is None else frontier.unionByName(found).distinct()
        frontier = materialize(ahead.join(done.select("page_id"), "page_id", "left_anti"))
        depth += 1
    return done if done is not None else frontier.select("page_id", F.lit(0).cast("bigint").alias("depth"), "worker")


def centroids_of(places: DataFrame) -> DataFrame:
    """(worker, centre) from (worker, vector) rows: the mean of each component, rounded to 4."""
    parts = places.select("worker", F.posexplode("vector").alias("pos", "x")).groupBy("worker", "pos").agg(F.round(F.avg(F.col("x").cast("double")), 4).alias("x"))
    return parts.groupBy("worker").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "x"))), lambda s: s["x"]).alias("centre"))


def workers_by_proximity(places: DataFrame, centroids: DataFrame) -> DataFrame:
    """Partition by nearness: (page_id, vector) to the nearest centroid (worker, centre).

    One centroid per worker: a stated, small set, which is counted before it is broadcast.
    """
    centroids = materialize(centroids)
    if centroids.count() > BROADCAST_IDS // 1000:
        raise ValueError("more centroids than a broadcast should hold")
    near = places.join(F.broadcast(centroids)).withColumn("distance", F.aggregate(F.zip_with("vector", "centre", lambda a, b: (a - b) * (a - b)), F.lit(0.0).cast("double"), lambda s, x: s + x))
    return near.groupBy("page_id").agg(F.min_by("worker", F.struct("distance", "worker")).alias("worker"))


def partition_load(done: DataFrame) -> DataFrame:
    return done.groupBy("worker").agg(F.count(F.lit(1)).alias("pages"))
