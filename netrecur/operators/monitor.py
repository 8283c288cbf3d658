"""Monitoring an overlay: diameter, horizons, path counts, degree-directed walks, flooding, resilience."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netrecur.functions.metrics import Metric
from netrecur.operators.routes import Ids, all_paths, id_frame, routes
from netrecur.plans.fixpoint import RecursivePlan, fixpoint
from netrecur.plans.ledger import Ledger
from netrecur.plans.storage import materialize
from netrecur.sources.graphs import clean


def hop_distances(edges: DataFrame, sources: Ids = None, recursion: str | None = None) -> DataFrame:
    """src, dst, cost (hops) of every reachable pair of different vertices."""
    recursion = recursion or ("left" if sources is not None else "right")
    return routes(edges, Metric.hops(), sources=sources, recursion=recursion, vector=False)[0]


def diameter(edges: DataFrame, sample_sources: Ids = None) -> DataFrame:
    """Largest finite hop distance; with ``sample_sources`` a lower bound from these sources."""
    return hop_distances(edges, sample_sources).agg(F.max("cost").cast("bigint").alias("diameter"))


def average_path_length(edges: DataFrame) -> DataFrame:
    return hop_distances(edges).agg(F.round(F.avg("cost"), 6).alias("avg_hops"), F.count(F.lit(1)).alias("pairs"))


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()


def components(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """(id, component): the least id reachable over links read both ways."""
    ids = vertices_of(edges) if vertices is None else vertices.select("id").union(vertices_of(edges)).distinct()
    both = clean(edges).select("src", "dst")
    links = materialize(both.union(both.select("dst", "src")).distinct())

    def step(delta: DataFrame, _: DataFrame) -> DataFrame:
        return delta.join(links, F.col("id") == F.col("src")).select(F.col("dst").alias("id"), "component")

    plan = RecursivePlan("components", ids.select("id", F.col("id").alias("component")), step, ["id"], "id", [F.col("component")], F.col("component"))
    return fixpoint(plan)[0]


def path_count(edges: DataFrame, start: int, end: int, max_hops: int, kind: str = "simple") -> DataFrame:
    """How many paths join a pair: simple paths or walks of at most ``max_hops``, shortest paths, or disjoint ones.

    disjoint counts the paths without a common inner vertex that the greedy search finds,
    at most ``max_hops`` of them.
    """
    edges = clean(edges)
    if kind == "disjoint":
        from netrecur.operators.policy import disjoint_paths

        return disjoint_paths(edges, start, end, max_hops).agg(F.count(F.lit(1)).alias("paths"))
    if kind == "simple":
        return all_paths(edges, Metric.hops(), max_hops=max_hops, sources=[start], dests=[end], recursion="left", restrict="dest").agg(F.count(F.lit(1)).alias("paths"))
    links = edges.select("src", "dst").distinct()
    at = edges.sparkSession.createDataFrame([(start, 1)], "at bigint, n bigint")
    total = None
    for _ in range(max_hops):
        at = materialize(at.join(links, F.col("at") == F.col("src")).groupBy(F.col("dst").alias("at")).agg(F.sum("n").alias("n")))
        here = at.where(F.col("at") == end).select("n")
        total = here if total is None else total.unionByName(here)
        if kind == "shortest" and here.head(1):
            return here.select(F.col("n").alias("paths"))
    return total.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("bigint").alias("paths"))


def horizon(edges: DataFrame, hops: int, sources: Ids = None) -> DataFrame:
    """src, id, hops: every vertex within ``hops`` of each source, itself at 0."""
    edges = materialize(clean(edges).select("src", "dst").distinct())
    seeds = id_frame(edges.sparkSession, sources)
    seeds = vertices_of(edges) if seeds is None else seeds
    state = seeds.select(F.col("id").alias("src"), "id", F.lit(0).cast("bigint").alias("hops")).distinct()
    front = state
    links = edges.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"))
    for h in range(1, hops + 1):
        reached = front.join(links, F.col("id") == F.col("e_src")).select("src", F.col("e_dst").alias("id")).distinct()
        front = materialize(reached.join(state.select("src", "id"), ["src", "id"], "left_anti").withColumn("hops", F.lit(h).cast("bigint")))
        state = state.unionByName(front)
    return state


def horizon_stats(within: DataFrame, files: DataFrame) -> DataFrame:
    """Per source: peers in its horizon, their files, free-loaders (who share nothing), average files with zeros.

    ``within`` is a horizon, ``files`` has (id, item).
    """
    held = files.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    joined = within.join(held, "id", "left").withColumn("n", F.coalesce("n", F.lit(0)))
    return joined.groupBy("src").agg(
        F.count(F.lit(1)).alias("peers"), F.sum("n").cast("bigint").alias("files"), F.sum((F.col("n") == 0).cast("bigint")).alias("free_loaders"), F.round(F.avg("n"), 6).alias("avg_files")
    )


def popular_files(within: DataFrame, files: DataFrame, k: int) -> DataFrame:
    """The k files held by most peers of each horizon: src, rank, item, peers.  Draws go to the lesser item."""
    counted = within.join(files, "id").groupBy("src", "item").agg(F.count_distinct("id").alias("peers"))
    order = Window.partitionBy("src").orderBy(F.desc("peers"), "item")
    return counted.withColumn("rank", F.row_number().over(order).cast("bigint")).where(F.col("rank") <= k).select("src", "rank", "item", "peers")


def degree_walk(edges: DataFrame, start: int, fanout: int, ttl: int) -> tuple[DataFrame, Ledger]:
    """Search by degree: each reached vertex forwards to its ``fanout`` unvisited neighbours of highest degree.

    Reached vertices (id, hop), and messages per hop: one for each neighbour forwarded to.
    """
    edges = materialize(clean(edges).select("src", "dst").distinct())
    degree = edges.groupBy(F.col("dst").alias("d_id")).agg(F.count(F.lit(1)).alias("degree"))
    ranked = materialize(edges.join(degree, F.col("dst") == F.col("d_id")).select("src", "dst", "degree"))
    seen = edges.sparkSession.createDataFrame([(start, 0)], "id bigint, hop bigint")
    front, ledger = seen, Ledger("by degree")
    for hop in range(1, ttl + 1):
        ahead = front.select(F.col("id").alias("src")).join(ranked, "src").join(seen.select(F.col("id").alias("dst")), "dst", "left_anti")
        order = Window.partitionBy("src").orderBy(F.desc("degree"), "dst")
        chosen = materialize(ahead.withColumn("r", F.row_number().over(order)).where(F.col("r") <= fanout))
        front = materialize(chosen.select(F.col("dst").alias("id")).distinct().withColumn("hop", F.lit(hop).cast("bigint")))
        messages, new = chosen.count(), front.count()
        ledger.add(hop, messages, messages, new)
        seen = seen.unionByName(front)
        if not new:
            break
    return seen, ledger


def flood_against_degree(edges: DataFrame, start: int, ttl: int, fanout: int, files: DataFrame, wanted: DataFrame) -> DataFrame:
    """Two ways of passing a query on: design, messages, reached, items (of ``wanted``), recall of these."""
    wanted = materialize(wanted.select("item").distinct())
    total, out = wanted.count(), []
    for design, (reached, ledger) in (("flood", flood(edges, start, ttl)), ("degree", degree_walk(edges, start, fanout, ttl))):
        items = F.broadcast(reached).join(files, "id").select("item").distinct().join(wanted.select("item"), "item").agg(F.count_distinct("item")).first()[0]
        out.append((design, ledger.total("shipped", 1), reached.count(), items, round(items / max(total, 1), 6)))
    return edges.sparkSession.createDataFrame(out, "design string, messages bigint, reached bigint, items bigint, recall double")


def flood(edges: DataFrame, start: int, ttl: int) -> tuple[DataFrame, Ledger]:
    """Reached vertices (id, hop), and messages per hop: every reached vertex passes the query on over all its links."""
    edges = materialize(clean(edges).select("src", "dst").distinct())
    seen = edges.sparkSession.createDataFrame([(start, 0)], "id bigint, hop bigint")
    front, ledger = seen, Ledger("flood")
    for hop in range(1, ttl + 1):
        sent = materialize(front.select(F.col("id").alias("src")).join(edges, "src").select(F.col("dst").alias("id")))
        front = materialize(sent.distinct().join(seen.select("id"), "id", "left_anti").withColumn("hop", F.lit(hop).cast("bigint")))
        messages, new = sent.count(), front.count()
        ledger.add(hop, messages, messages, new)
        seen = seen.unionByName(front)
        if not new:
            break
    return seen, ledger


def flood_search(edges: DataFrame, start: int, ttl: int, files: DataFrame, wanted: DataFrame) -> DataFrame:
    """Items of ``wanted`` found within ``ttl`` hops, and at how many: item, hop."""
    reached, _ = flood(edges, start, ttl)
    met = F.broadcast(reached).join(files, "id").groupBy("item").agg(F.min("hop").alias("hop"))
    return met.join(wanted.select("item").distinct(), "item").select("item", "hop")


def resilience(edges: DataFrame, failed: DataFrame, pairs: DataFrame, max_hops: int) -> DataFrame:
    """Per pair of live vertices: live walks of at most ``max_hops``, and whether any is left: src, dst, live_paths, routable."""
    gone = failed.select(F.col("id").alias("gone"))
    live = clean(edges).select("src", "dst").distinct()
    for end in ("src", "dst"):
        live = live.join(gone, F.col(end) == F.col("gone"), "left_anti")
    live = materialize(live)
    asked = pairs.join(gone, F.col("src") == F.col("gone"), "left_anti").join(gone, F.col("dst") == F.col("gone"), "left_anti").select("src", "dst").distinct()
    at = asked.select("src", F.col("src").alias("at")).distinct().withColumn("n", F.lit(1).cast("bigint"))
    found = None
    links = live.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"))
    for _ in range(max_hops):
        at = materialize(at.join(links, F.col("at") == F.col("e_src")).groupBy("src", F.col("e_dst").alias("at")).agg(F.sum("n").alias("n")))
        found = at if found is None else found.unionByName(at)
    total = found.groupBy("src", F.col("at").alias("dst")).agg(F.sum("n").cast("bigint").alias("live_paths"))
    return asked.join(total, ["src", "dst"], "left").select("src", "dst", F.coalesce("live_paths", F.lit(0)).alias("live_paths"), F.coalesce(F.col("live_paths") > 0, F.lit(False)).alias("routable"))
