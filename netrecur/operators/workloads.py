"""The experiments: message overhead by askers, density and size, and the benefit of sharing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netrecur.functions.metrics import Metric
from netrecur.operators.monitor import components, vertices_of
from netrecur.operators.routes import closure, routes
from netrecur.operators.sharing import sequential_costs
from netrecur.plans.ledger import crossover
from netrecur.plans.storage import materialize
from netrecur.sources import graphs
from netrecur.sources.tables import read


def overlay_connected(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The overlay on all its ids, with a link from the least id of every smaller component to that of the largest."""
    edges = graphs.overlay(spark, sf_dir).select("src", "dst", "cost")
    n = min(1000, read(spark, sf_dir, "part", "p_partkey").count())
    found = materialize(components(edges, spark.range(n).select("id")))
    giant = found.groupBy("component").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "component").first()["component"]
    repair = found.select(F.col("component").alias("src"), F.lit(giant).alias("dst"), F.lit(1).cast("bigint").alias("cost")).where("src != dst").distinct()
    return materialize(edges.unionByName(graphs.mirror(repair)))


def overhead_by_askers(edges: DataFrame, counts: list[int], metric: Metric | None = None) -> tuple[DataFrame, dict]:
    """Messages per vertex of three plans over the number of asking vertices, and where the lines cross.

    Plans: right (all pairs, whoever asks), left_none (left recursion, results stay
    where they are found), left_all (every result returns to its asker, one message
    each).  Left recursion explores for each asker alone, so one run for all vertices,
    counted by asker, gives every point of the line.
    Rows: plan, sources, messages, per_vertex (rounded to 6).
    """
    spark, metric = edges.sparkSession, metric or Metric.hops()
    edges = materialize(edges)
    order = materialize(graphs.askers(edges))
    n = order.count()
    _, right = routes(edges, metric, recursion="right", vector=False)
    found, left = routes(edges, metric, sources=order.where(F.col("place") < max(counts)).select("id"), recursion="left", vector=False, tally="src")
    results = found.groupBy("src").agg(F.count(F.lit(1)).alias("results"))
    each = order.join(left.tally, F.col("id") == F.col("src"), "left").drop("src").join(results, F.col("id") == F.col("src"), "left")
    points = spark.createDataFrame([(c,) for c in sorted(set(counts))], "sources bigint")
    # Each point sums the askers before it; the points are a stated short list.
    summed = each.join(F.broadcast(points), F.col("place") < F.col("sources")).groupBy("sources").agg(F.coalesce(F.sum("shipped"), F.lit(0)).alias("none"), F.coalesce(F.sum("results"), F.lit(0)).alias("results"))
    plans = F.explode(F.array(*[F.struct(F.lit(name).alias("plan"), value.cast("bigint").alias("messages")) for name, value in (("right", F.lit(right.messages)), ("left_none", F.col("none")), ("left_all", F.col("none") + F.col("results")))]))
    rows = materialize(summed.select("sources", plans.alias("p")).select("p.plan", "sources", "p.messages", F.round(F.col("p.messages") / n, 6).alias("per_vertex")))
    lines: dict[str, list[tuple[int, float]]] = {"left_none": [(0, 0.0)], "left_all": [(0, 0.0)]}
    for r in rows.orderBy("sources").collect():
        if r["plan"] in lines:
            lines[r["plan"]].append((r["sources"], r["per_vertex"]))
    return rows, {k: crossover(v, right.per_vertex(n)) for k, v in lines.items()}


def sweep_points(vertices: int) -> list[int]:
    """One, two, five and ten in a hundred, then every tenth, of the vertices."""
    return sorted({max(1, vertices * s // 100) for s in (1, 2, 5, *range(10, 101, 10))})


def pair_queries(edges: DataFrame, share: float, count: int | None = None) -> DataFrame:
    """Query i: the i-th asker to a destination drawn from a ``share`` of the vertices, by a fixed rule: query_id, src, dst."""
    first = materialize(graphs.askers(edges, count))
    n = vertices_of(edges).count()
    size = max(1, -(-int(share * n * 1000) // 1000))
    pool = graphs.askers(edges, size, by=6101).select(F.col("id").alias("dst"), F.col("place").alias("slot"))
    return first.select(F.col("place").alias("query_id"), F.col("id").alias("src"), (F.col("place") * 104729 % size).alias("slot")).join(pool, "slot").where("src != dst").select("query_id", "src", "dst")


def benefit_of_sharing(edges: DataFrame, shares: list[float], count: int | None = None) -> DataFrame:
    """One pair query per vertex, asked one after another, with and without sharing, by share of destinations.

    Rows: destinations (percent), mode, queries, messages, hits, per_vertex and hit_rate (rounded to 6).
    """
    edges = materialize(edges)
    n, asked, names = vertices_of(edges).count(), None, {}
    for i, share in enumerate(shares):
        queries = pair_queries(edges, share, count)
        for mode in (True, False):
            names[2 * i + mode] = (round(share * 100), "shared" if mode else "alone")
            some = queries.withColumn("run", F.lit(2 * i + mode)).withColumn("share", F.lit(mode))
            asked = some if asked is None else asked.unionByName(some)
    rows = sequential_costs(edges, asked)
    of = F.create_map(*[F.lit(x) for run, (percent, _) in names.items() for x in (run, percent)])
    mode = F.create_map(*[F.lit(x) for run, (_, m) in names.items() for x in (run, m)])
    return rows.select(of[F.col("run")].cast("bigint").alias("destinations"), mode[F.col("run")].alias("mode"), "queries", "messages", "hits", F.round(F.col("messages") / n, 6).alias("per_vertex"), F.round(F.col("hits") / F.col("queries"), 6).alias("hit_rate"))


def density_sweep(spark: SparkSession, sf_dir: str, per: list[int]) -> DataFrame:
    """All pairs by right recursion on overlays of different density: links (per vertex), vertices, rounds, messages, per_vertex."""
    out = []
    for k in per:
        g = materialize(graphs.overlay(spark, sf_dir, per=k))
        n = vertices_of(g).count()
        _, ledger = routes(g, Metric.hops(), vector=False)
        out.append((k, n, ledger.rounds, ledger.messages, round(ledger.per_vertex(n), 6)))
    return spark.createDataFrame(out, "links bigint, vertices bigint, rounds bigint, messages bigint, per_vertex double")


def size_sweep(spark: SparkSession, sf_dir: str, sizes: list[int]) -> DataFrame:
    """The same over the number of vertices at three links each: vertices, rounds, messages, per_vertex."""
    out = []
    for size in sizes:
        g = materialize(graphs.overlay(spark, sf_dir, most=size))
        n = vertices_of(g).count()
        _, ledger = routes(g, Metric.hops(), vector=False)
        out.append((n, ledger.rounds, ledger.messages, round(ledger.per_vertex(n), 6)))
    return spark.createDataFrame(out, "vertices bigint, rounds bigint, messages bigint, per_vertex double")


def dataflows(edges: DataFrame, seeds: list[int]) -> DataFrame:
    """Four plans of three queries: plan, query, answer (pairs, summed costs, diameter), rounds.

    Right, left and squaring answer for all vertices; magic for ``seeds`` alone.
    """
    rows = []
    for plan in ("right", "left", "square", "magic"):
        options = {"sources": seeds, "restrict": "source"} if plan == "magic" else {"recursion": plan}
        reach, one = closure(edges, **options)
        best, two = routes(edges, Metric.sum(), vector=False, **options)
        hops, three = routes(edges, Metric.hops(), vector=False, **options)
        rows += [(plan, "reachable", reach.count(), one.rounds), (plan, "shortest", best.agg(F.sum("cost")).first()[0] or 0, two.rounds), (plan, "diameter", hops.agg(F.max("cost")).first()[0] or 0, three.rounds)]
    return edges.sparkSession.createDataFrame(rows, "plan string, query string, answer bigint, rounds bigint")


def central_against_distributed(edges: DataFrame, refreshes: int = 1) -> DataFrame:
    """Best paths at one server against in-network: execution, pairs, messages, busiest (facts at the busiest vertex).

    The server is sent every link at each refresh and every answer has to come back;
    in the network the facts travel, and a vertex holds its own routes alone.
    """
    edges = materialize(edges)
    links = edges.count()
    central, _ = routes(edges, Metric.hops(), vector=False, execution="central")
    spread, ledger = routes(edges, Metric.hops(), vector=False)
    pairs, held = central.count(), spread.groupBy("src").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    rows = [("central", pairs, refreshes * (links + pairs), links + pairs), ("distributed", spread.count(), links + ledger.messages, held)]
    return edges.sparkSession.createDataFrame(rows, "execution string, pairs bigint, messages bigint, busiest bigint")
