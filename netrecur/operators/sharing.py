"""Sharing between queries: cached routes, reverse-path caching, merged metrics."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netrecur.functions.metrics import Metric
from netrecur.functions.vectors import hops_of, sub_paths, suffixes
from netrecur.operators.routes import Ids, id_frame, only, routes
from netrecur.plans.ledger import Ledger
from netrecur.plans.fixpoint import partitions_for
from netrecur.plans.storage import loop_settings, materialize
from netrecur.sources.graphs import clean

ROUTE = "src bigint, dst bigint, cost bigint, path array<bigint>"


class RouteCache:
    """Best known routes by (src, dst), as answers leave them on the way back.

    With ``edges`` and a metric the cost of every kept part is that of its own links;
    without, links.
    """

    def __init__(self, spark, edges: DataFrame | None = None, metric: Metric | None = None):
        self.spark, self.metric = spark, metric or Metric.hops()
        self.links = None if edges is None else materialize(self.metric.weighted(clean(edges), None).groupBy("src", "dst").agg(F.min(self.metric.signed(F.col("w"))).alias("w")))
        self.table = spark.createDataFrame([], ROUTE)

    def put(self, answers: DataFrame, parts: str = "suffix") -> None:
        """Keep each answer and its suffixes, or all its parts, with their own cost."""
        pieces = answers.select(F.explode(suffixes(F.col("path")) if parts == "suffix" else sub_paths(F.col("path"))).alias("path")).distinct()
        if self.links is None:
            priced = pieces.withColumn("cost", (F.size("path") - 1).cast("bigint"))
        else:
            # A path's links are as many as its length: small groups, folded in order of position.
            steps = pieces.select("path", F.explode(hops_of(F.col("path"))).alias("h")).select("path", F.col("h.pos").alias("pos"), F.col("h.src").alias("src"), F.col("h.dst").alias("dst"))
            found = steps.join(self.links, ["src", "dst"]).groupBy("path").agg(F.array_sort(F.collect_list(F.struct("pos", "w"))).alias("ws"))
            first = self.metric.signed(F.element_at("ws", 1)["w"])
            priced = found.select("path", F.aggregate(F.slice("ws", 2, F.size("ws")), first, lambda total, x: self.metric.combine(total, self.metric.signed(x["w"]))).alias("cost"))
        new = priced.select(F.element_at("path", 1).alias("src"), F.element_at("path", -1).alias("dst"), "cost", "path")
        rank = F.struct(self.metric.signed(F.col("cost")).alias("rank"), "path", "cost")
        merged = self.table.unionByName(new).groupBy("src", "dst").agg(F.min(rank).alias("b")).select("src", "dst", "b.cost", "b.path")
        self.table = materialize(merged)

    def get(self, ids: DataFrame) -> DataFrame:
        return self.table.join(ids.select(F.col("id").alias("__id")), F.col("src") == F.col("__id"), "left_semi")


def explode_suffixes(answers: DataFrame) -> DataFrame:
    """Every suffix of every answer as (src, dst, path)."""
    pieces = answers.select(F.explode(suffixes(F.col("path"))).alias("path"))
    return pieces.select(F.element_at("path", 1).alias("src"), F.element_at("path", -1).alias("dst"), "path").distinct()


def answer_pairs(edges: DataFrame, pairs: DataFrame, share: bool = True, batch: int = 32, parts: str = "suffix") -> tuple[DataFrame, DataFrame]:
    """Shortest-hop answers of (query_id, src, dst) queries asked in order, and a row per batch of what it cost.

    A query walks forward from its source.  Where ``share`` holds and the walk meets a
    vertex with a cached route to the destination, it takes that route instead of
    going on; the answer then leaves its suffixes in the cache.  Queries of one batch
    run together and share only with earlier batches.
    Answers: query_id, src, dst, cost, path.  Costs: batch, queries, messages, probes, hits.
    """
    spark = edges.sparkSession
    links = materialize(clean(edges).select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst")).distinct())
    cache, answers, costs = RouteCache(spark), None, []
    bounds = pairs.agg(F.min("query_id"), F.max("query_id")).first()
    if bounds[0] is None:
        return spark.createDataFrame([], "query_id bigint, src bigint, dst bigint, cost bigint, path array<bigint>"), spark.createDataFrame([], "batch int, queries bigint, messages bigint, probes bigint, hits bigint")
    for number, first in enumerate(range(bounds[0], bounds[1] + 1, batch)):
        asked = materialize(pairs.where(F.col("query_id").between(first, first + batch - 1)).where("src != dst"))
        front = asked.select("query_id", F.col("dst").alias("goal"), F.col("src").alias("at"), F.array("src").alias("path"))
        seen = materialize(front.select("query_id", "at"))
        done = spark.createDataFrame([], "query_id bigint, path array<bigint>")
        open_ids = asked.select("query_id")
        messages = probes = hits = 0
        with loop_settings(spark, partitions_for(links, links.count())):
            front, depth = materialize(front), 0
            while front.head(1):
                if share:
                    probes += front.count()
                    known = front.join(cache.table.select(F.col("src").alias("c_src"), F.col("dst").alias("c_dst"), F.col("path").alias("c_path")), (F.col("at") == F.col("c_src")) & (F.col("goal") == F.col("c_dst")))
                    closed = materialize(known.select("query_id", "at", F.concat("path", F.slice("c_path", 2, F.size("c_path"))).alias("path")))
                    hits += closed.count()
                    done = done.unionByName(closed.select("query_id", "path"))
                    front = front.join(closed.select("query_id", "at"), ["query_id", "at"], "left_anti")
                depth += 1
                moved = front.join(links, F.col("at") == F.col("e_src")).select("query_id", "goal", F.col("e_dst").alias("at"), F.concat("path", F.array("e_dst")).alias("path"))
                shipped = moved.join(seen, ["query_id", "at"], "left_anti")
                shipped = materialize(shipped)
                messages += shipped.count()
                new = shipped.groupBy("query_id", "goal", "at").agg(F.min("path").alias("path"))
                new = materialize(new)
                done = materialize(done.unionByName(new.where("at = goal").select("query_id", "path")))
                # A query is settled when an answer is no longer than any path still open.
                settled = done.groupBy("query_id").agg(F.min(F.size("path") - 1).alias("n")).where(F.col("n") <= depth + (1 if share else 0)).select("query_id")
                seen = materialize(seen.unionByName(new.select("query_id", "at")))
                front = materialize(new.where("at != goal").join(settled, "query_id", "left_anti"))
        best = done.groupBy("query_id").agg(F.min(F.struct(F.size("path").alias("n"), "path")).alias("b")).select("query_id", F.col("b.path").alias("path"))
        found = materialize(asked.join(best, "query_id").select("query_id", "src", "dst", (F.size("path") - 1).cast("bigint").alias("cost"), "path"))
        if share:
            cache.put(found, parts)
        returned = found.count()
        costs.append((number, open_ids.count(), messages + returned, probes, hits))
        answers = found if answers is None else answers.unionByName(found)
    return answers, spark.createDataFrame(costs, "batch int, queries bigint, messages bigint, probes bigint, hits bigint")


def sequential_costs(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """What pair queries cost if they are asked one after another: run, queries, messages, hits.

    ``queries`` is (run, query_id, src, dst, share).  A query walks forward from its source
    until no shorter route can be left; each improvement it ships is a message, and the
    answer one more.  With ``share`` every answer leaves its suffixes on the way back, and
    a walk goes no further where an earlier answer of its run left a route to its goal; a
    query that meets one is a hit.

    An answer is the route of fewest links and least vector, however it was found.  So the
    answers alone tell which vertices know a route when a query starts, and all queries of
    all runs are walked in one loop, without waiting for each other.
    """
    links = materialize(clean(edges).select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst")).distinct())
    asked = materialize(queries.where("src != dst"))
    answers, _ = routes(edges, Metric.hops(), dests=asked.select(F.col("dst").alias("id")).distinct(), recursion="right")
    found = materialize(asked.join(answers.select("src", "dst", F.col("cost").alias("n"), "path"), ["src", "dst"]))
    steps = found.where("share").select("run", F.col("dst").alias("goal"), "query_id", "n", F.posexplode("path").alias("pos", "at")).where("pos < n")
    # Suffixes of such routes are such routes, so every vertex has one, from the first answer that passed it on.
    known = materialize(steps.groupBy("run", "goal", "at").agg(F.min("query_id").alias("since"), F.min(F.col("n") - F.col("pos")).alias("left")))
    p = partitions_for(links, asked.count())
    messages, met = None, None
    with loop_settings(edges.sparkSession, p):
        placed = materialize(links.repartition(p, "e_src"))
        known = materialize(known.repartition(p, "at").withColumnsRenamed({"run": "k_run", "goal": "k_goal", "at": "k_at"}))
        front = materialize(found.select("run", "query_id", F.col("dst").alias("goal"), F.col("src").alias("at"), "n", "share", F.lit(False).alias("helped")).repartition(p, "at"))
        seen, depth = front.select("run", "query_id", "at"), 0
        while front.head(1):
            probe = (F.col("run") == F.col("k_run")) & (F.col("goal") == F.col("k_goal")) & (F.col("at") == F.col("k_at")) & (F.col("since") < F.col("query_id"))
            probed = materialize(front.join(known, probe, "left").select(*front.columns, "left"))
            stopped = probed.where("left is not null")
            met = stopped.select("run", "query_id") if met is None else met.unionByName(stopped.select("run", "query_id"))
            # A route of n links is known once a stop lies on one; the last step is then not taken.
            helped = stopped.where(F.col("left") + depth == F.col("n")).select(F.col("run").alias("h_run"), F.col("query_id").alias("h_query")).distinct()
            open_ends = probed.where("left is null").drop("left").join(helped, (F.col("run") == F.col("h_run")) & (F.col("query_id") == F.col("h_query")), "left")
            active = open_ends.withColumn("helped", F.col("helped") | F.col("h_run").isNotNull()).drop("h_run", "h_query").where((F.col("n") > depth + 1) | (F.col("n") == depth + 1) & ~F.col("helped"))
            moved = active.join(placed, F.col("at") == F.col("e_src")).select("run", "query_id", "goal", F.col("e_dst").alias("at"), "n", "share", "helped").repartition(p, "at")
            shipped = materialize(moved.join(seen, ["run", "query_id", "at"], "left_anti"))
            counted = materialize(shipped.groupBy("run").agg(F.count(F.lit(1)).alias("m")))
            messages = counted if messages is None else messages.unionByName(counted)
            # A walk ends where its goal is: nothing as far away is looked at.
            front = materialize(shipped.where((F.col("at") != F.col("goal")) & (F.col("n") > depth + 1)).distinct())
            seen = materialize(seen.unionByName(shipped.select("run", "query_id", "at").distinct()))
            depth += 1
    base = found.groupBy("run").agg(F.count(F.lit(1)).alias("queries"))
    sent = messages.groupBy("run").agg(F.sum("m").alias("m")) if messages is not None else base.select("run", F.lit(0).alias("m"))
    hits = met.distinct().groupBy("run").agg(F.count(F.lit(1)).alias("hits")) if met is not None else base.select("run", F.lit(0).alias("hits"))
    return base.join(sent, "run", "left").join(hits, "run", "left").select("run", "queries", (F.coalesce("m", F.lit(0)) + F.col("queries")).cast("bigint").alias("messages"), F.coalesce("hits", F.lit(0)).cast("bigint").alias("hits"))


def merged_best_paths(edges: DataFrame, metrics: list[Metric], sources=None, recursion: str = "right") -> tuple[DataFrame, Ledger]:
    """One exploration for several metrics: src, dst, metric, cost.

    A fact carries the value of every metric; it is kept while it improves at least one
    of them and dropped only when all reject it.
    """
    edges = clean(edges)
    values = [f"v{i}" for i in range(len(metrics))]
    links = edges.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"), *[m.signed(m.init()).alias(f"e_{v}") for m, v in zip(metrics, values, strict=True)])
    links = materialize(links)
    base = links.select(F.col("e_src").alias("src"), F.col("e_dst").alias("dst"), *[F.col(f"e_{v}").alias(v) for v in values])
    signed = [(lambda a, b, m=m: m.signed(m.combine(m.signed(a), m.signed(b)))) for m in metrics]
    spark, ledger = edges.sparkSession, Ledger("merged")
    keys = ["src", "dst"]
    p = max(1, min(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))))

    def least(frame: DataFrame) -> DataFrame:
        return frame.groupBy(*keys).agg(*[F.min(v).alias(f"b_{v}") for v in values])

    with loop_settings(spark, p):
        delta = materialize(base.repartition(p, "src").distinct())
        best = materialize(least(delta))
        n = delta.count()
        ledger.add(1, n, n, n)
        number = 1
        while n:
            number += 1
            moved = delta.join(links, F.col("e_dst") == F.col("src")).select(F.col("e_src").alias("src"), "dst", *[s(F.col(f"e_{v}"), F.col(v)).alias(v) for s, v in zip(signed, values, strict=True)]).where("src != dst")
            moved = materialize(moved.repartition(p, "src"))
            joined = moved.count()
            better = F.col(f"b_{values[0]}").isNull()
            for v in values:
                better = better | (F.col(v) < F.col(f"b_{v}"))
            fresh = moved.join(best, keys, "left").where(better).select(*keys, *values)
            shipped = fresh.count()
            # Of one round, what another fact of the round beats in every metric need not go on.
            tops = least(fresh).select(*[F.col(k) for k in keys], *[F.col(f"b_{v}").alias(f"t_{v}") for v in values])
            some = F.lit(False)
            for v in values:
                some = some | (F.col(v) == F.col(f"t_{v}"))
            delta = materialize(_undominated(fresh.join(tops, keys).select(*keys, *values).distinct(), values))
            n = delta.count()
            ledger.add(number, joined, shipped, n)
            best = materialize(best.unionByName(least(delta)).groupBy(*keys).agg(*[F.min(f"b_{v}").alias(f"b_{v}") for v in values]))
    rows = F.explode(F.array(*[F.struct(F.lit(m.name).alias("metric"), m.signed(F.col(f"b_{v}")).alias("cost")) for m, v in zip(metrics, values, strict=True)]))
    out = best.select(*keys, rows.alias("r")).select("src", "dst", "r.metric", "r.cost")
    return out, ledger


def _undominated(frame: DataFrame, values: list[str]) -> DataFrame:
    """Facts of one round and pair that no other beats or equals in every value and beats in one.

    The facts of a pair in a round are at most its in-links' facts, folded in one array per pair.
    """
    packed = frame.groupBy("src", "dst").agg(F.collect_set(F.struct(*values)).alias("facts"))

    def beaten(f):
        def beats(g):
            no_worse, strictly = F.lit(True), F.lit(False)
            for v in values:
                no_worse = no_worse & (g[v] <= f[v])
                strictly = strictly | (g[v] < f[v])
            return no_worse & strictly

        return F.exists("facts", beats)

    return packed.select("src", "dst", F.explode(F.filter("facts", lambda f: ~beaten(f))).alias("f")).select("src", "dst", *[F.col(f"f.{v}").alias(v) for v in values])


def _ranks(frame: DataFrame, column: str) -> DataFrame:
    """``frame`` with the mean rank of its value; only the distinct values are sorted, with their counts."""
    counts = frame.groupBy(F.col(column).alias("__v")).agg(F.count(F.lit(1)).alias("__n"))
    before = F.sum("__n").over(Window.orderBy("__v").rowsBetween(Window.unboundedPreceding, -1))
    ranked = counts.select("__v", (F.coalesce(before, F.lit(0)) + (F.col("__n") + 1) / 2).alias(f"__r_{column}"))
    return frame.join(ranked, F.col(column) == F.col("__v")).drop("__v")


def metric_correlation(rows: DataFrame, columns: list[str], method: str = "value") -> DataFrame:
    """Correlation of every two metric columns over links or paths: a, b, corr (rounded to 6).

    ``method`` value is Pearson's, rank that of the ranks (equal values share their mean rank).
    """
    names = columns
    if method == "rank":
        for c in columns:
            rows = _ranks(rows, c)
        names = [f"__r_{c}" for c in columns]
    pairs = [(i, j) for i in range(len(columns)) for j in range(i + 1, len(columns))]
    row = rows.agg(*[F.round(F.corr(names[i], names[j]), 6).alias(f"c{k}") for k, (i, j) in enumerate(pairs)])
    return row.select(F.explode(F.array(*[F.struct(F.lit(columns[i]).alias("a"), F.lit(columns[j]).alias("b"), F.col(f"c{k}").alias("corr")) for k, (i, j) in enumerate(pairs)])).alias("r")).select("r.*")


def path_correlation(edges: DataFrame, metrics: list[Metric], method: str = "value") -> DataFrame:
    """Correlation over pairs of ends of the best values by different metrics: a, b, corr."""
    joined = None
    for i, m in enumerate(metrics):
        best = routes(edges, m, vector=False)[0].select("src", "dst", F.col("cost").alias(f"m{i}"))
        joined = best if joined is None else joined.join(best, ["src", "dst"])
    names = F.create_map(*[F.lit(x) for i, m in enumerate(metrics) for x in (f"m{i}", m.name)])
    return metric_correlation(materialize(joined), [f"m{i}" for i in range(len(metrics))], method).select(names[F.col("a")].alias("a"), names[F.col("b")].alias("b"), "corr")


def should_merge(edges: DataFrame, a: str, b: str, least: float = 0.5) -> bool:
    """Merging pays where good paths for one metric are good for the other."""
    value = metric_correlation(edges, [a, b]).first()
    return value is not None and value["corr"] is not None and abs(value["corr"]) >= least


def share_ratio(found: DataFrame, askers: Ids) -> DataFrame:
    """How far the routes of the askers rest on common facts: used, shared, ratio.

    A route rests on the best route of each vertex it passes to the same end.  ``used``
    are the facts that any asker's routes rest on, ``shared`` those of two askers or more.
    """
    own = only(found, "src", id_frame(found.sparkSession, askers))
    facts = own.select(F.col("src").alias("asker"), "dst", F.posexplode("path").alias("pos", "at"), F.size("path").alias("n")).where("pos < n - 1")
    by = facts.groupBy("at", "dst").agg(F.count_distinct("asker").alias("askers"))
    row = by.agg(F.count(F.lit(1)).alias("used"), F.coalesce(F.sum((F.col("askers") > 1).cast("bigint")), F.lit(0)).alias("shared"))
    return row.select("used", "shared", F.round(F.coalesce(F.try_divide("shared", "used"), F.lit(0.0)), 6).alias("ratio"))


def reach_count(edges: DataFrame) -> DataFrame:
    """Approximate number of vertices each vertex reaches, by merging sketches instead of pairs: id, reach.

    State is one fixed-size sketch per vertex, so this stands where all pairs cannot.
    """
    links = materialize(clean(edges).select("src", "dst").distinct())
    state = materialize(links.groupBy(F.col("src").alias("id")).agg(F.hll_sketch_agg("dst").alias("sketch")).withColumn("reach", F.hll_sketch_estimate("sketch")))
    while True:
        told = links.join(state.select(F.col("id").alias("dst"), F.col("sketch").alias("theirs")), "dst").groupBy(F.col("src").alias("id")).agg(F.hll_union_agg("theirs").alias("theirs"))
        both = state.join(told, "id", "left").select("id", F.when(F.col("theirs").isNull(), F.col("sketch")).otherwise(F.hll_union("sketch", "theirs")).alias("sketch"), F.col("reach").alias("was"))
        new = materialize(both.withColumn("reach", F.hll_sketch_estimate("sketch")))
        if not new.where("reach != was").head(1):
            return new.select("id", "reach")
        state = new.select("id", "sketch", "reach")
