"""Reachability and path operators: closure, enumeration, best path, k best, distance vector.

``recursion`` chooses the evaluation order of the same rules:

* ``right``: facts are held by their source and grow backwards over incoming links;
  one exploration serves every asker;
* ``left``: facts are held by their current end and grow forwards, so only what the
  askers need is explored, once per asker;
* ``square``: facts join facts, doubling the length each round;
* ``auto`` (paths): whichever of these is expected to ship least.

Links to themselves and with null ends are left out; negative costs are refused.
Frames of ids (``sources``, ``dests``) may be lists or frames with a column id.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from netrecur.functions.metrics import Metric
from netrecur.functions.vectors import append_link, in_path, prepend_link, shown
from netrecur.plans.chooser import choose_plan, graph_stats
from netrecur.plans.fixpoint import RecursivePlan, Salts, fixpoint, partitions_for, settled
from netrecur.plans.ledger import Ledger
from netrecur.plans.storage import loop_settings, materialize, new_path
from netrecur.sources.graphs import clean

#: Id frames up to this many rows may be broadcast, after they have been counted.
BROADCAST_IDS = 1_000_000
Ids = DataFrame | list | None


def id_frame(spark: SparkSession, ids: Ids) -> DataFrame | None:
    if ids is None or isinstance(ids, DataFrame):
        return ids
    return spark.createDataFrame([(i,) for i in ids], "id bigint").distinct()


def only(frame: DataFrame, column: str, ids: DataFrame | None, how: str = "left_semi") -> DataFrame:
    """Rows whose ``column`` is (or with left_anti is not) among ``ids``; broadcast only if few."""
    if ids is None:
        return frame
    keys = ids.select(F.col("id").alias("__id")).distinct()
    side = F.broadcast(keys) if keys.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS else keys
    return frame.join(side, F.col(column) == F.col("__id"), how)


def base_routes(edges: DataFrame, vector: bool = True) -> DataFrame:
    """Every link as a path of one hop: src, dst, cost (from w), hops, path."""
    columns = ["src", "dst", F.col("w").alias("cost"), *([F.lit(1).alias("hops")] if vector else [])]
    extra = [c for c in edges.columns if c in ("oldest_at", "expires_at")]
    return edges.select(*columns, *([F.array("src", "dst").alias("path")] if vector else []), *extra)


def _timed(extra: list[str], one: str, other: str) -> list[Column]:
    return [F.least(F.col(f"{one}{c}"), F.col(f"{other}{c}")).alias(c) for c in extra]


def extend_right(delta: DataFrame, links: DataFrame, combine, vector: bool, extra: list[str], on: Column | None = None) -> DataFrame:
    """Prepend an incoming link: facts meet links at the fact's source."""
    joined = delta.join(links, F.col("e_dst") == F.col("src") if on is None else on)
    path = [(F.col("hops") + 1).alias("hops"), prepend_link(F.col("e_src"), F.col("path")).alias("path")] if vector else []
    return joined.select(F.col("e_src").alias("src"), "dst", combine(F.col("e_w"), F.col("cost")).alias("cost"), *path, *_timed(extra, "", "e_"))


def extend_left(delta: DataFrame, links: DataFrame, combine, vector: bool, extra: list[str], on: Column | None = None) -> DataFrame:
    """Append an outgoing link: facts meet links at the fact's end."""
    joined = delta.join(links, F.col("e_src") == F.col("dst") if on is None else on)
    path = [(F.col("hops") + 1).alias("hops"), append_link(F.col("path"), F.col("e_dst")).alias("path")] if vector else []
    return joined.select("src", F.col("e_dst").alias("dst"), combine(F.col("cost"), F.col("e_w")).alias("cost"), *path, *_timed(extra, "", "e_"))


def _square(delta: DataFrame, state: DataFrame, combine, vector: bool, extra: list[str]) -> DataFrame:
    """New facts before old ones and old ones before new ones."""

    def joined(front: DataFrame, back: DataFrame) -> DataFrame:
        f, b = (x.select(*[F.col(c).alias(f"{side}{c}") for c in x.columns]) for side, x in (("f_", front), ("b_", back)))
        path = [(F.col("f_hops") + F.col("b_hops")).alias("hops"), F.concat(F.col("f_path"), F.slice(F.col("b_path"), 2, F.size("b_path"))).alias("path")] if vector else []
        both = f.join(b, F.col("f_dst") == F.col("b_src"))
        return both.select(F.col("f_src").alias("src"), F.col("b_dst").alias("dst"), combine(F.col("f_cost"), F.col("b_cost")).alias("cost"), *path, *_timed(extra, "f_", "b_"))

    old = state.join(delta.select(F.col("src").alias("n_src"), F.col("dst").alias("n_dst")), (F.col("src") == F.col("n_src")) & (F.col("dst") == F.col("n_dst")), "left_anti")
    return joined(delta, state).unionByName(joined(old, delta))


def magic(edges: DataFrame, seeds: DataFrame, forward: bool = True) -> DataFrame:
    """(id): the seeds and every vertex they reach (or, backwards, that reaches them)."""
    near, far = ("src", "dst") if forward else ("dst", "src")
    links, p = _placed(edges.select(F.col(near).alias("near"), F.col(far).alias("far")).distinct(), "near")
    plan = RecursivePlan("magic", seeds.select("id").distinct(), lambda delta, _: delta.join(links, F.col("near") == F.col("id")).select(F.col("far").alias("id")), ["id"], "id")
    return fixpoint(plan, partitions=p)[0]


def _placed(links: DataFrame, column: str) -> tuple[DataFrame, int]:
    """``links`` shipped once to the vertex in ``column``, and the partitions they are on."""
    links = materialize(links)
    p = partitions_for(links, links.count())
    with loop_settings(links.sparkSession, p):
        return settled(links.repartition(p, column))[0], p


def routes(
    edges: DataFrame,
    metric: Metric | None = None,
    sources: Ids = None,
    dests: Ids = None,
    recursion: str = "right",
    selection: bool = True,
    max_hops: int | None = None,
    bound: int | None = None,
    restrict: str | None = None,
    admit: Callable[[DataFrame], DataFrame] | None = None,
    keep: int = 1,
    vector: bool = True,
    vertices: DataFrame | None = None,
    name: str | None = None,
    known: DataFrame | None = None,
    tally: str | None = None,
    execution: str = "distributed",
) -> tuple[DataFrame, Ledger]:
    """Paths and the ledger of how they were found.

    ``recursion`` auto takes the plan that the chooser expects to ship least for this
    many sources on this graph.  ``known`` are routes of earlier queries over the same
    links (src, dst, cost, path), which need not be found again.  ``tally`` makes the
    ledger count shipped facts by src or dst.  ``execution`` central gathers all links at
    one server, which answers alone: one task, one shipped fact per link, none later.
    ``restrict`` is the magic restriction: source, dest or both.  ``bound`` keeps costs
    strictly under it, inside the recursion where the metric never falls along a path.
    ``admit`` filters candidates before they are shipped, so before selection.
    Columns: src, dst, cost, hops, path (an array), and oldest_at, expires_at if the edges have them.
    """
    spark = edges.sparkSession
    metric = metric or Metric.sum()
    metric.require(selection, max_hops, bound is not None)
    edges = metric.weighted(clean(edges), vertices)
    if metric.inflationary and edges.agg(F.min("w")).first()[0] is not None and edges.agg(F.min("w")).first()[0] < 0:
        raise ValueError("costs must not be negative")
    seeds, goals = id_frame(spark, sources), id_frame(spark, dests)
    if recursion == "auto":
        stats = graph_stats(edges)
        choice = choose_plan(stats, seeds.distinct().count() if seeds is not None else stats.vertices, goals.distinct().count() if goals is not None else None)
        recursion, restrict = choice.recursion, restrict or (choice.restrict if seeds is not None else None)
        restrict = "dest" if restrict == "both" and goals is None else restrict
    if restrict in ("source", "both") and seeds is not None:
        edges = only(edges, "src", magic(edges, seeds))
    if restrict in ("dest", "both") and goals is not None:
        edges = only(edges, "dst", magic(edges, goals, forward=False))
    extra = [c for c in ("oldest_at", "expires_at") if c in edges.columns]
    location = "dst" if recursion == "left" else "src"
    rows = edges.count()
    p = 1 if execution == "central" else partitions_for(edges, rows)
    meet, held = ("e_src", "dst") if recursion == "left" else ("e_dst", "src")
    with loop_settings(spark, p):
        links = edges.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"), F.col("w").alias("e_w"), *[F.col(c).alias(f"e_{c}") for c in extra])
        # Squaring joins facts with facts, so links are placed for the two linear orders only.
        salts = Salts(links, meet, rows, p) if recursion != "square" else None
        if salts:
            links = salts.repeated(links, meet, "e_salt")
        links, _ = settled(links.repartition(p, meet, *(["e_salt"] if salts else [])))
    guard = vector and (not selection or keep > 1 or not metric.inflationary)
    if not vector and (not selection or max_hops is not None or keep > 1 or metric.mean):
        raise ValueError("only plain selection works without vectors")

    def step(delta: DataFrame, state: DataFrame) -> DataFrame:
        if salts:
            delta = delta.withColumnRenamed("salt", "__salt")
        if recursion == "square":
            found = _square(delta, state, metric.combine, vector, extra)
            if guard:
                found = found.where(F.size(F.array_distinct("path")) == F.size("path"))
        else:
            grow = extend_left if recursion == "left" else extend_right
            if guard:
                # The new end must not be on the old vector, checked before the vector is built.
                end = "e_dst" if recursion == "left" else "e_src"
                delta = delta.withColumn("__old", F.col("path"))
                joined = delta.join(links, matched(meet, held)).where(~in_path(F.col("__old"), F.col(end)))
                path = append_link(F.col("path"), F.col("e_dst")) if recursion == "left" else prepend_link(F.col("e_src"), F.col("path"))
                ends = ["src", F.col("e_dst").alias("dst")] if recursion == "left" else [F.col("e_src").alias("src"), "dst"]
                found = joined.select(*ends, metric.combine(F.col("cost"), F.col("e_w")).alias("cost"), (F.col("hops") + 1).alias("hops"), path.alias("path"), *_timed(extra, "", "e_"))
            else:
                found = grow(delta, links, metric.combine, vector, extra, matched(meet, held))
        found = found.where("src != dst")
        if max_hops is not None:
            found = found.where(F.col("hops") <= max_hops)
        if bound is not None and metric.inflationary:
            found = found.where(F.col("cost") < bound)
        return salted(admit(found) if admit else found)

    def matched(link: str, fact: str) -> Column:
        return (F.col(link) == F.col(fact)) & (F.col("e_salt") == F.col("__salt")) if salts else F.col(link) == F.col(fact)

    def salted(facts: DataFrame) -> DataFrame:
        return facts.withColumn("salt", salts.salt(F.col(held), F.col("src" if held == "dst" else "dst"))) if salts else facts

    base = base_routes(edges, vector)
    if recursion == "left":
        base = only(base, "src", seeds)
    if recursion == "right":
        base = only(base, "dst", goals)
    if known is not None:
        base = base.unionByName(known.select("src", "dst", "cost", *([(F.size("path") - 1).alias("hops"), "path"] if vector else []))) if not extra else base
    if bound is not None and metric.inflationary:
        base = base.where(F.col("cost") < bound)
    if admit:
        base = admit(base)
    base = salted(base)
    signed = metric.signed(F.col("cost"))
    rank = [signed, F.col("hops"), F.col("path")] if vector else [signed]
    keys = [*(["src", "dst"] if selection else ["src", "dst", "path"]), *(["salt"] if salts else [])]
    width = 8 * (F.lit(3) + F.size("path")) if vector else F.lit(24)
    plan = RecursivePlan(name or recursion, base, step, keys, [location, "salt"] if salts else location, rank if selection else None, signed if selection else None, keep, metric.better == "max", width, tally)
    found, ledger = fixpoint(plan, rows=rows, partitions=p)
    found = found.drop("salt")
    if execution == "central":
        # What the server does on its own travels nowhere; what travels is every link, once.
        ledger.rows = [(n, joined, rows if n == 1 else 0, kept, 8 * 3 * rows if n == 1 else 0) for n, joined, _, kept, _ in ledger.rows]
    if metric.load:
        loads = vertices.select(F.col("id").alias("dst"), F.col(metric.load).cast("bigint").alias("__end"))
        if metric.inner:
            starts = loads.select(F.col("dst").alias("src"), F.col("__end"))
            found = found.join(starts, "src").withColumn("cost", F.col("cost") - F.col("__end")).drop("__end")
        else:
            found = found.join(loads, "dst").withColumn("cost", F.col("cost") + F.col("__end")).drop("__end")
    if bound is not None:
        found = found.where(F.col("cost") < bound)
    if metric.mean:
        found = found.withColumn("cost", F.round(F.col("cost") / F.col("hops"), 6))
    return only(only(found, "src", seeds), "dst", goals), ledger


def best_path(edges: DataFrame, metric: Metric | None = None, **options) -> DataFrame:
    """One row per pair: src, dst, path (text), cost, hops.  Draws go to fewer hops, then the lesser vector."""
    if metric and metric.mean:
        return mean_path(edges, metric, **options)
    found, _ = routes(edges, metric, **options)
    return found.withColumn("path", shown(F.col("path"))) if "path" in found.columns else found


def mean_path(edges: DataFrame, metric: Metric, max_hops: int, **options) -> DataFrame:
    """Best by a mean over links: not monotone, so paths up to ``max_hops`` are enumerated."""
    found, _ = routes(edges, metric, selection=False, max_hops=max_hops, **options)
    least = found.groupBy("src", "dst").agg(F.min(F.struct(F.col("cost") if metric.better == "min" else -F.col("cost"), "hops", "path", F.col("cost").alias("value"))).alias("b"))
    return least.select("src", "dst", shown(F.col("b.path")).alias("path"), F.col("b.value").alias("cost"), "b.hops")


def all_paths(edges: DataFrame, metric: Metric | None = None, max_hops: int | None = None, **options) -> DataFrame:
    """Every simple path: src, dst, path (array), cost, hops."""
    return routes(edges, metric, selection=False, max_hops=max_hops, **options)[0]


def best_k_paths(edges: DataFrame, k: int, metric: Metric | None = None, max_hops: int | None = None, simple: bool = True, **options) -> DataFrame:
    """The k best paths of each pair: src, dst, rank, path, cost.

    With ``max_hops`` the k best simple paths of at most that length, by enumeration.
    ``simple=False`` lets a path pass a vertex again; then every pair needs to hold only
    its k best while the recursion runs, and the answer is exact without a bound.  For
    simple paths that selection loses answers (all k of a vertex may lead through the
    vertex that asks), so it is refused.
    """
    from pyspark.sql import Window

    metric = metric or Metric.sum()
    if simple and max_hops is None:
        raise ValueError("simple paths need max_hops: the k best of a neighbour may all lead through the vertex that asks")
    found, _ = routes(edges, metric, selection=False, max_hops=max_hops, **options) if simple else _best_walks(edges, k, metric, **options)
    order = Window.partitionBy("src", "dst").orderBy(metric.signed(F.col("cost")), "hops", "path")
    ranked = found.withColumn("rank", F.row_number().over(order).cast("bigint")).where(F.col("rank") <= k)
    return ranked.select("src", "dst", "rank", shown(F.col("path")).alias("path"), "cost")


def _best_walks(edges: DataFrame, k: int, metric: Metric) -> tuple[DataFrame, Ledger]:
    """Right recursion where a pair holds its k best walks; costs must grow along a walk."""
    edges = metric.weighted(clean(edges), None)
    if not metric.inflationary or (edges.agg(F.min("w")).first()[0] or 1) <= 0:
        raise ValueError("walks need costs over zero")
    links, _ = _placed(edges.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"), F.col("w").alias("e_w")), "e_dst")

    def step(delta: DataFrame, _: DataFrame) -> DataFrame:
        return extend_right(delta, links, metric.combine, True, [])

    return fixpoint(RecursivePlan("walks", base_routes(edges), step, ["src", "dst"], "src", [F.col("cost"), F.col("hops"), F.col("path")], F.col("cost"), k))


def source_routing(edges: DataFrame, metric: Metric | None = None, sources: Ids = None, ship_results: bool = True) -> tuple[DataFrame, Ledger]:
    """Every source explores forwards for itself and, with ``ship_results``, gets each route back as one message.

    Left recursion without magic restriction: what is explored for one source is of no
    use to another.
    """
    found, ledger = routes(edges, metric, sources=sources, recursion="left", name="source routing")
    if ship_results:
        found = materialize(found)
        ledger.results = found.count()
    return found, ledger


def any_path(edges: DataFrame, **options) -> DataFrame:
    """Some path per pair: the first found, so one of fewest hops, the least vector of those."""
    return best_path(edges, Metric.hops(), **options).select("src", "dst", "path", F.col("hops").cast("bigint").alias("hops"))


def closure(edges: DataFrame, sources: Ids = None, dests: Ids = None, max_hops: int | None = None, recursion: str = "right", restrict: str | None = None) -> tuple[DataFrame, Ledger]:
    """Reachable pairs (src, dst) without vectors; a vertex on a cycle reaches itself."""
    spark, edges = edges.sparkSession, clean(edges).select("src", "dst").distinct()
    seeds, goals = id_frame(spark, sources), id_frame(spark, dests)
    if restrict in ("source", "both") and seeds is not None:
        edges = only(edges, "src", magic(edges, seeds))
    if restrict in ("dest", "both") and goals is not None:
        edges = only(edges, "dst", magic(edges, goals, forward=False))
    edges = materialize(edges)
    links, p = _placed(edges.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst")), "e_src" if recursion == "left" else "e_dst")

    def step(delta: DataFrame, state: DataFrame) -> DataFrame:
        if recursion == "left":
            return delta.join(links, F.col("e_src") == F.col("dst")).select("src", F.col("e_dst").alias("dst"))
        if recursion == "right":
            return delta.join(links, F.col("e_dst") == F.col("src")).select(F.col("e_src").alias("src"), "dst")
        front, back = (x.select(F.col("src").alias(f"{s}src"), F.col("dst").alias(f"{s}dst")) for s, x in (("f_", delta), ("b_", state)))
        one = front.join(back, F.col("f_dst") == F.col("b_src")).select(F.col("f_src").alias("src"), F.col("b_dst").alias("dst"))
        front, back = (x.select(F.col("src").alias(f"{s}src"), F.col("dst").alias(f"{s}dst")) for s, x in (("f_", state), ("b_", delta)))
        return one.unionByName(front.join(back, F.col("f_dst") == F.col("b_src")).select(F.col("f_src").alias("src"), F.col("b_dst").alias("dst")))

    base = edges
    if recursion == "left":
        base = only(base, "src", seeds)
    if recursion == "right":
        base = only(base, "dst", goals)
    if max_hops is None:
        place = "dst" if recursion == "left" else "src"
        state, ledger = fixpoint(RecursivePlan(f"closure {recursion}", base, step, ["src", "dst"], place), partitions=p)
        return only(only(state, "src", seeds), "dst", goals), ledger
    # A bounded closure grows by single links, whichever side they are added on.
    ledger, grow = Ledger("bounded"), step if recursion != "square" else (lambda delta, _: delta.join(links, F.col("e_dst") == F.col("src")).select(F.col("e_src").alias("src"), "dst"))
    state = delta = materialize(base)
    ledger.add(1, delta.count(), delta.count(), delta.count())
    for number in range(2, max_hops + 1):
        delta = materialize(grow(delta, state).distinct().join(state, ["src", "dst"], "left_anti"))
        new = delta.count()
        ledger.add(number, new, new, new)
        if not new:
            break
        state = state.unionByName(delta)
    return only(only(state, "src", seeds), "dst", goals), ledger


#: Links of one group up to which a task squares it alone, and pairs in one batch of its results.
GROUP_LINKS, PAIRS_OUT = 1000, 1 << 16


def _squared(batches):
    """src, dst of the closure of every row of links, each squared until nothing is new."""
    out, rows = [], 0
    for batch in batches:
        held = batch.column("links")
        flat, ends = held.flatten(), np.cumsum(pc.list_value_length(held).to_numpy())
        links = np.stack([flat.field(c).to_numpy() for c in ("src", "dst")])
        for some in np.split(links, ends[:-1], axis=1):
            ids, place = np.unique(some, return_inverse=True)
            place = place.reshape(2, -1)
            reach = np.zeros((len(ids), len(ids)), np.float32)
            reach[place[0], place[1]] = 1
            known, more = -1, np.count_nonzero(reach)
            while more > known:
                reach = np.maximum(reach, reach @ reach > 0).astype(np.float32)
                known, more = more, np.count_nonzero(reach)
            src, dst = np.nonzero(reach)
            out.append((ids[src], ids[dst]))
            rows += len(src)
            if rows >= PAIRS_OUT:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=["src", "dst"])
                out, rows = [], 0
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=["src", "dst"])


def closure_of_groups(edges: DataFrame, group: str) -> DataFrame:
    """Reachable pairs (src, dst) by squaring, of links (src, dst, ``group``) most of which come in groups of their own.

    A group of at most ``GROUP_LINKS`` links without a vertex of another group is squared
    in one task, and only its links travel.  All other groups are squared together by ``closure``.
    """
    spark = edges.sparkSession
    path = new_path(spark, "links")
    clean(edges).select("src", "dst", F.col(group).alias("of")).write.option("compression", "zstd").parquet(path)
    links = spark.read.parquet(path)
    ends = links.select("of", F.col("src").alias("id")).unionByName(links.select("of", F.col("dst").alias("id")))
    named = F.count("of")
    several = (F.min("of") != F.max("of")) | ((named > 0) & (named < F.count(F.lit(1))))
    common = ends.groupBy("id").agg(several.alias("several")).where("several").select("id")
    large = links.groupBy("of").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > GROUP_LINKS).select("of")
    other = materialize(ends.join(common, "id").select("of").unionByName(large).distinct()).withColumnRenamed("of", "other")
    rest = not other.isEmpty()
    alone = links.join(other, F.col("of").eqNullSafe(F.col("other")), "left_anti") if rest else links
    each = alone.groupBy("of").agg(F.collect_list(F.struct("src", "dst")).alias("links"))
    out = each.select("links").mapInArrow(_squared, "src long, dst long")
    if rest:
        out = out.unionByName(closure(links.join(other, F.col("of").eqNullSafe(F.col("other")), "left_semi"), recursion="square")[0])
    return out


def closure_sql(edges: DataFrame, max_hops: int) -> DataFrame:
    """Pairs within ``max_hops`` by a recursive common table expression of Spark SQL.

    A second backend for small graphs: the engine allows neither duplicate removal
    inside the recursion nor, by default, more than a hundred rounds or a million rows.
    """
    name = f"links_{uuid.uuid4().hex}"
    clean(edges).select("src", "dst").distinct().createOrReplaceTempView(name)
    return edges.sparkSession.sql(
        f"WITH RECURSIVE reach AS (SELECT src, dst, 1 AS hops FROM {name} UNION ALL SELECT r.src, l.dst, r.hops + 1 FROM reach r JOIN {name} l ON l.src = r.dst WHERE r.hops < {int(max_hops)}) SELECT DISTINCT src, dst FROM reach"
    )


def distance_vector(edges: DataFrame, metric: Metric | None = None, tie: str = "all", sources: Ids = None, dests: Ids = None) -> DataFrame:
    """src, dst, next_hop, cost without vectors: least costs first, then the neighbours that attain them.

    ``tie`` all keeps every such neighbour, canonical the least one.
    """
    metric = metric or Metric.sum()
    best, _ = routes(edges, metric, sources=None, dests=dests, recursion="right", vector=False)
    links = metric.weighted(clean(edges), None).select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"), F.col("w").alias("e_w")).distinct()
    direct = links.select(F.col("e_src").alias("src"), F.col("e_dst").alias("dst"), F.col("e_dst").alias("next_hop"), F.col("e_w").alias("cost"))
    through = best.join(links, F.col("e_dst") == F.col("src")).select(F.col("e_src").alias("src"), "dst", F.col("e_dst").alias("next_hop"), metric.combine(F.col("e_w"), F.col("cost")).alias("cost"))
    offered = direct.unionByName(through).where("src != dst").distinct()
    hops = offered.join(best.select("src", "dst", "cost"), ["src", "dst", "cost"]).select("src", "dst", "next_hop", "cost")
    if tie == "canonical":
        hops = hops.groupBy("src", "dst", "cost").agg(F.min("next_hop").alias("next_hop"))
    return only(hops, "src", id_frame(edges.sparkSession, sources)).select("src", "dst", "next_hop", "cost")


def distance_vector_batched(edges: DataFrame, metric: Metric | None = None, max_rounds: int = 1000) -> tuple[DataFrame, Ledger]:
    """The classical protocol: a vertex whose vector changed sends all of it, as one map, to each neighbour.

    Messages are (changed vertex, neighbour) pairs.  Columns: src, dst, cost.
    """
    metric = metric or Metric.sum()
    links = materialize(metric.weighted(clean(edges), None).select("src", "dst", "w").groupBy("src", "dst").agg(F.min("w").alias("w")))
    ledger = Ledger("batched")
    table = materialize(links.select("src", "dst", F.col("w").alias("cost"), F.lit(True).alias("changed")))
    ledger.add(1, links.count(), links.count(), table.count())
    for number in range(2, max_rounds):
        sent = table.where("changed").select("src").distinct()
        vectors = table.join(sent, "src").groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", "cost"))).alias("vector"))
        mail = materialize(links.select(F.col("src").alias("to"), F.col("dst").alias("sender"), "w").join(vectors.withColumnRenamed("src", "sender"), "sender"))
        messages = mail.count()
        if not messages:
            break
        offers = mail.select(F.col("to").alias("src"), "w", F.explode("vector").alias("dst", "c")).where("src != dst").select("src", "dst", metric.combine(F.col("w"), F.col("c")).alias("offer"))
        least = offers.groupBy("src", "dst").agg(F.min("offer").alias("offer"))
        joined = table.drop("changed").join(least, ["src", "dst"], "full_outer")
        better = F.col("offer").isNotNull() & (F.col("cost").isNull() | (F.col("offer") < F.col("cost")))
        table = materialize(joined.select("src", "dst", F.when(better, F.col("offer")).otherwise(F.col("cost")).alias("cost"), better.alias("changed")))
        changed = table.where("changed").count()
        ledger.add(number, messages, messages, changed)
        if not changed:
            break
    return table.drop("changed"), ledger
