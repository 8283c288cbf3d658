"""Policies on paths: exclusions, distrust, must-pass; and greedy disjoint paths.

Exclusions are (src, excluded) rows.  A frame of them is broadcast only while it has
few rows; beyond that Spark joins it by source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netrecur.functions.metrics import Metric
from netrecur.functions.vectors import hops_of, shown
from netrecur.operators.routes import BROADCAST_IDS, Ids, routes
from netrecur.sources.graphs import clean


def _small(frame: DataFrame) -> DataFrame:
    return F.broadcast(frame) if frame.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS else frame


def _banned(exclusions: DataFrame) -> DataFrame:
    """One row per source with all it excludes."""
    return exclusions.where("src is not null and excluded is not null").groupBy(F.col("src").alias("__by")).agg(F.collect_set("excluded").alias("__banned"))


def permitted_paths(found: DataFrame, exclusions: DataFrame, mode: str = "all", scope: str = "source") -> DataFrame:
    """Paths that the policy admits.

    ``mode`` all: no vertex excluded by the source is on the path.  per_pair: literal
    pairing, a path passes if some vertex excluded by its source is off it (a source
    without exclusions then has none).  ``scope`` transit: every vertex but the last
    enforces its own exclusions on the rest of the path.
    """
    if scope == "transit":
        hits = found.select("src", "dst", "path", F.posexplode("path").alias("pos", "at")).join(_small(_banned(exclusions)), F.col("at") == F.col("__by"))
        bad = hits.where(F.arrays_overlap(F.slice("path", F.col("pos") + 2, F.size("path")), "__banned")).select(F.col("src").alias("b_src"), F.col("path").alias("b_path")).distinct()
        return found.join(bad, (F.col("src") == F.col("b_src")) & (F.col("path") == F.col("b_path")), "left_anti")
    if mode == "all":
        return found.join(_small(_banned(exclusions)), (F.col("src") == F.col("__by")) & F.arrays_overlap("path", "__banned"), "left_anti")
    pairs = exclusions.select(F.col("src").alias("x_src"), "excluded").distinct()
    return found.join(_small(pairs), (F.col("src") == F.col("x_src")) & ~F.array_contains(F.col("path"), F.col("excluded")), "left_semi")


def best_permitted(edges: DataFrame, exclusions: DataFrame, metric: Metric | None = None, sources: Ids = None, dests: Ids = None) -> DataFrame:
    """Best path per pair under each source's own exclusions, enforced before selection.

    Left recursion: the facts of a source are its own, so one source's pruning never
    hides a path that another may use.
    """
    banned = _small(_banned(exclusions))

    def admit(candidates: DataFrame) -> DataFrame:
        return candidates.join(banned, (F.col("src") == F.col("__by")) & F.arrays_overlap("path", "__banned"), "left_anti")

    found, _ = routes(edges, metric, sources=sources, dests=dests, recursion="left", admit=admit)
    return found.withColumn("path", shown(F.col("path")))


def best_trusted(edges: DataFrame, distrust: DataFrame, metric: Metric | None = None, **options) -> DataFrame:
    """Best paths when vertex ``by`` ignores what neighbour ``reporter`` tells it: such links are of no use to longer paths.

    The direct link to the reporter stays usable; only routes learned from it are ignored.
    """
    pairs = _small(distrust.select("by", "reporter").distinct())

    def admit(candidates: DataFrame) -> DataFrame:
        told = (F.col("src") == F.col("by")) & (F.element_at("path", 2) == F.col("reporter")) & (F.size("path") > 2)
        return candidates.join(pairs, told, "left_anti")

    found, _ = routes(edges, metric, recursion="right", admit=admit, **options)
    return found.withColumn("path", shown(F.col("path")))


def must_pass(found: DataFrame, ids: list[int], how: str = "any") -> DataFrame:
    """Paths through any, or all, of the stated vertices (a filter of enumerated paths)."""
    wanted = F.array(*[F.lit(i).cast("bigint") for i in sorted(set(ids))])
    if how == "any":
        return found.where(F.arrays_overlap("path", wanted))
    return found.where(F.size(F.array_intersect("path", wanted)) == len(set(ids)))


def via_path(edges: DataFrame, start: int, via: list[int], end: int, metric: Metric | None = None) -> DataFrame:
    """Best path from ``start`` over the stops in order to ``end``: src, dst, path, cost.  Legs may share vertices."""
    metric = metric or Metric.sum()
    stops = [start, *via, end]
    out = None
    for a, b in zip(stops, stops[1:], strict=False):
        leg, _ = routes(edges, metric, sources=[a], dests=[b], recursion="left")
        leg = leg.select("src", "dst", "path", "cost")
        if out is None:
            out = leg
            continue
        nxt = leg.select(F.col("src").alias("n_src"), F.col("dst").alias("n_dst"), F.col("path").alias("n_path"), F.col("cost").alias("n_cost"))
        out = out.join(nxt, F.col("dst") == F.col("n_src")).select("src", F.col("n_dst").alias("dst"), F.concat("path", F.slice("n_path", 2, F.size("n_path"))).alias("path"), metric.combine(F.col("cost"), F.col("n_cost")).alias("cost"))
    return out


def disjoint_paths(edges: DataFrame, start: int, end: int, k: int, kind: str = "node", directed: bool = True, metric: Metric | None = None) -> DataFrame:
    """Greedy: best path, then best path that avoids what the earlier ones used; rank, path, cost.

    Inner vertices (node) or links (edge) are avoided; a used direct link is avoided
    in both kinds, so it is not found again.  The exact problem is hard; this is a heuristic.
    """
    spark, rest, rows = edges.sparkSession, clean(edges), []
    for rank in range(1, k + 1):
        found, _ = routes(rest, metric, sources=[start], dests=[end], recursion="left", restrict="dest")
        best = found.select("path", "cost").first()
        if best is None:
            break
        path = list(best["path"])
        rows.append((rank, ">".join(map(str, path)), best["cost"]))
        used = list(zip(path, path[1:], strict=False)) if kind == "edge" or len(path) == 2 else []
        if not directed:
            used += [(b, a) for a, b in used]
        inner = path[1:-1] if kind == "node" else []
        if inner:
            rest = rest.where(~F.col("src").isin(inner) & ~F.col("dst").isin(inner))
        for a, b in used:
            rest = rest.where(~((F.col("src") == a) & (F.col("dst") == b)))
    return spark.createDataFrame(rows, "rank bigint, path string, cost bigint")


def link_rows(found: DataFrame) -> DataFrame:
    """The links of every path: src, dst, pos, from_id, to_id."""
    each: Column = F.explode(hops_of(F.col("path"))).alias("h")
    return found.select("src", "dst", each).select("src", "dst", F.col("h.pos").alias("pos"), F.col("h.src").alias("from_id"), F.col("h.dst").alias("to_id"))
