"""Changing networks: soft-state links, stamped routes, incremental maintenance."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.functions.metrics import Metric
from netrecur.functions.vectors import hops_of
from netrecur.operators.routes import routes
from netrecur.plans.fixpoint import RecursivePlan, fixpoint
from netrecur.plans.storage import materialize, release
from netrecur.sources.graphs import clean

COLUMNS = ["src", "dst", "cost", "hops", "path"]


def latest(feed: DataFrame, as_of: str | None = None) -> DataFrame:
    """The last report of every link up to a moment; reports of one moment go by event_id."""
    seen = feed.where(F.col("ts") <= F.lit(as_of).cast("timestamp_ntz")) if as_of else feed
    last = seen.groupBy("src", "dst").agg(F.max_by(F.struct("cost", "up", "ts"), F.struct("ts", "event_id")).alias("r"))
    return last.select("src", "dst", "r.cost", "r.up", "r.ts")


def live_links(feed: DataFrame, as_of: str, ttl: str) -> DataFrame:
    """Links alive at ``as_of``: last reported up no longer than ``ttl`` ago; src, dst, cost, seen_at, expires_at."""
    last = latest(feed, as_of).where("up")
    expires = F.col("ts") + F.expr(f"INTERVAL {ttl}")
    return last.select("src", "dst", "cost", F.col("ts").alias("seen_at"), expires.alias("expires_at")).where(F.col("expires_at") > F.lit(as_of).cast("timestamp_ntz"))


def ttl_sweep(feed: DataFrame, as_of: str, ttls: list[str]) -> DataFrame:
    """Freshness against traffic by time-out: ttl, alive (links held), stale (of these, held past a down report), renewals needed a day."""
    last = latest(feed, as_of)
    # The last up report of each link, whatever came after: what a receiver that missed the down report still holds.
    held = latest(feed.where("up"), as_of).select("src", "dst", F.col("ts").alias("up_ts"))
    both = held.join(last.select("src", "dst", "up"), ["src", "dst"])
    moment = F.lit(as_of).cast("timestamp_ntz")
    out = None
    for ttl in ttls:
        alive = F.col("up_ts") + F.expr(f"INTERVAL {ttl}") > moment
        day = F.expr("INTERVAL 1 DAY")
        per_day = F.floor(F.unix_seconds((F.lit("2000-01-01").cast("timestamp_ntz") + day).cast("timestamp")) - F.unix_seconds(F.lit("2000-01-01").cast("timestamp_ntz").cast("timestamp")))
        seconds = F.unix_seconds((F.lit("2000-01-01").cast("timestamp_ntz") + F.expr(f"INTERVAL {ttl}")).cast("timestamp")) - F.unix_seconds(F.lit("2000-01-01").cast("timestamp_ntz").cast("timestamp"))
        row = both.agg(
            F.coalesce(F.sum(alive.cast("bigint")), F.lit(0)).alias("alive"),
            F.coalesce(F.sum((alive & ~F.col("up")).cast("bigint")), F.lit(0)).alias("stale"),
            F.ceil(F.coalesce(F.sum(alive.cast("bigint")), F.lit(0)) * F.first(per_day / seconds)).cast("bigint").alias("renewals"),
        ).select(F.lit(ttl).alias("ttl"), "alive", "stale", "renewals")
        out = row if out is None else out.unionByName(row)
    return out


def stamped_best(links: DataFrame, metric: Metric | None = None, **options) -> DataFrame:
    """Best routes with the stamp of their oldest link and their expiry: + oldest_at, expires_at."""
    return routes(links.withColumn("oldest_at", F.col("seen_at")).drop("seen_at"), metric, **options)[0]


class IncrementalRoutes:
    """Best routes kept up to date: new links extend what is known, gone links re-derive only what used them."""

    def __init__(self, edges: DataFrame, metric: Metric | None = None):
        self.metric = metric or Metric.sum()
        self.edges = materialize(self._grouped(edges))
        self.state, self.ledger = routes(self.edges, self.metric, name="initial")
        self.state = materialize(self.state.select(*COLUMNS))
        self.touched = 0

    def _grouped(self, edges: DataFrame) -> DataFrame:
        return clean(edges).select("src", "dst", "cost").groupBy("src", "dst").agg(F.min("cost").alias("cost"))

    def _grow(self, base: DataFrame, state: DataFrame) -> DataFrame:
        """Semi-naive from ``base`` on top of ``state``."""
        links = materialize(self.edges.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"), F.col("cost").alias("e_w")))
        held = state.select(*[F.col(c).alias(f"s_{c}") for c in ("src", "dst")], F.struct("cost", "hops", "path").alias("s_rank"))

        def better(found: DataFrame) -> DataFrame:
            joined = found.join(held, (F.col("src") == F.col("s_src")) & (F.col("dst") == F.col("s_dst")), "left")
            return joined.where(F.col("s_rank").isNull() | (F.struct("cost", "hops", "path") < F.col("s_rank"))).select(*COLUMNS)

        def step(delta: DataFrame, _: DataFrame) -> DataFrame:
            joined = delta.join(links, F.col("e_dst") == F.col("src")).where("e_src != dst")
            return better(joined.select(F.col("e_src").alias("src"), "dst", (F.col("e_w") + F.col("cost")).alias("cost"), (F.col("hops") + 1).alias("hops"), F.concat(F.array("e_src"), F.col("path")).alias("path")))

        rank = [F.col("cost"), F.col("hops"), F.col("path")]
        new, ledger = fixpoint(RecursivePlan("incremental", better(base), step, ["src", "dst"], "src", rank, F.col("cost")))
        self.ledger, self.touched = ledger, new.count()
        merged = state.join(new.select(F.col("src").alias("n_src"), F.col("dst").alias("n_dst")), (F.col("src") == F.col("n_src")) & (F.col("dst") == F.col("n_dst")), "left_anti").unionByName(new.select(*COLUMNS))
        return materialize(merged)

    def apply_inserts(self, added: DataFrame) -> None:
        """New or cheaper links.  First facts: known prefix, the new link, known suffix."""
        added = materialize(self._grouped(added))
        self.edges = materialize(self._grouped(self.edges.unionByName(added)))
        suffix = self.state.select(F.col("src").alias("x_src"), F.col("dst").alias("x_dst"), F.col("cost").alias("x_cost"), F.col("hops").alias("x_hops"), F.col("path").alias("x_path"))
        direct = added.select("src", "dst", "cost", F.lit(1).alias("hops"), F.array("src", "dst").alias("path"))
        onward = added.join(suffix, F.col("dst") == F.col("x_src")).where("src != x_dst")
        longer = onward.select("src", F.col("x_dst").alias("dst"), (F.col("cost") + F.col("x_cost")).alias("cost"), (F.col("x_hops") + 1).alias("hops"), F.concat(F.array("src"), F.col("x_path")).alias("path"))
        self.state = self._grow(materialize(direct.unionByName(longer)), self.state)

    def remove(self, gone: DataFrame) -> None:
        """Links that ceased: routes over them are dropped and their pairs derived again from what is left."""
        gone = materialize(gone.select(F.col("src").alias("g_src"), F.col("dst").alias("g_dst")).distinct())
        self.edges = materialize(self.edges.join(gone, (F.col("src") == F.col("g_src")) & (F.col("dst") == F.col("g_dst")), "left_anti"))
        used = self.state.select("src", "dst", F.explode(hops_of(F.col("path"))).alias("h")).join(gone, (F.col("h.src") == F.col("g_src")) & (F.col("h.dst") == F.col("g_dst")))
        lost = materialize(used.select(F.col("src").alias("l_src"), F.col("dst").alias("l_dst")).distinct())
        alive = materialize(self.state.join(lost, (F.col("src") == F.col("l_src")) & (F.col("dst") == F.col("l_dst")), "left_anti"))
        # What a lost pair's source can still offer in one step: its own links, alone or before surviving routes.
        sources = lost.select(F.col("l_src").alias("src")).distinct()
        own = self.edges.join(sources, "src", "left_semi")
        suffix = alive.select(F.col("src").alias("x_src"), F.col("dst").alias("x_dst"), F.col("cost").alias("x_cost"), F.col("hops").alias("x_hops"), F.col("path").alias("x_path"))
        direct = own.select("src", "dst", "cost", F.lit(1).alias("hops"), F.array("src", "dst").alias("path"))
        longer = own.join(suffix, F.col("dst") == F.col("x_src")).where("src != x_dst").select("src", F.col("x_dst").alias("dst"), (F.col("cost") + F.col("x_cost")).alias("cost"), (F.col("x_hops") + 1).alias("hops"), F.concat(F.array("src"), F.col("x_path")).alias("path"))
        self.state = self._grow(materialize(direct.unionByName(longer)), alive)

    def update(self, links: DataFrame) -> None:
        """Move to the given full set of links: dearer and missing ones are removed, then new and cheaper ones inserted."""
        now = materialize(self._grouped(links))
        before = self.edges.select(F.col("src").alias("b_src"), F.col("dst").alias("b_dst"), F.col("cost").alias("b_cost"))
        both = materialize(before.join(now, (F.col("src") == F.col("b_src")) & (F.col("dst") == F.col("b_dst")), "full_outer"))
        gone = both.where("b_src is not null and (src is null or cost > b_cost)").select(F.col("b_src").alias("src"), F.col("b_dst").alias("dst"))
        added = both.where("src is not null and (b_src is null or cost != b_cost)").select("src", "dst", "cost")
        if gone.head(1):
            self.remove(gone)
        if added.head(1):
            self.apply_inserts(added)

    def recompute(self) -> DataFrame:
        """The same state from scratch, for comparison."""
        return routes(self.edges, self.metric)[0].select(*COLUMNS)

    def close(self) -> None:
        """Release the state at the end of the query, its files included."""
        release(self.state, self.edges)
        self.state = self.edges = None


def route_validity(found: DataFrame, links: DataFrame) -> DataFrame:
    """How many of the routes still run over live links only: routes, valid, share (rounded to 6)."""
    routes_of = found.select("src", "dst", "path")
    steps = routes_of.select("src", "dst", "path", F.explode(hops_of(F.col("path"))).alias("h"))
    alive = links.select(F.col("src").alias("l_src"), F.col("dst").alias("l_dst")).distinct()
    broken = steps.join(alive, (F.col("h.src") == F.col("l_src")) & (F.col("h.dst") == F.col("l_dst")), "left_anti").select("src", "dst", "path").distinct()
    marked = routes_of.join(broken.withColumn("broken", F.lit(1)), ["src", "dst", "path"], "left")
    row = marked.agg(F.count(F.lit(1)).alias("routes"), F.count(F.when(F.col("broken").isNull(), 1)).alias("valid"))
    return row.select("routes", "valid", F.round(F.coalesce(F.try_divide("valid", "routes"), F.lit(1.0)), 6).alias("share"))
