"""Registered queries of variants: other plans, metrics, policies, counts and structures of the same methods."""

from __future__ import annotations

from pyspark.sql import functions as F

from netrecur.functions.hashing import scattered_sql
from netrecur.functions.metrics import Metric
from netrecur.functions.vectors import shown
from netrecur.operators import crawl, dynamics, monitor, policy, routes, sharing
from netrecur.plans.fixpoint import RecursivePlan, naive
from netrecur.queries import (
    BEST_VECTOR, LAST_SQL, REACH, SHOWN, VERTICES, N, O, _ends, _vectors, engine, enumerated, exclusions, keyed, nation, query, recursive,
)
from netrecur.sources import graphs
from netrecur.sources.tables import read

VECTOR = recursive(N, BEST_VECTOR, f"SELECT src, dst, {SHOWN.format(p='b.p')} AS path, b.c AS cost, b.h AS hops FROM best")


def _naive(spark, sf):
    links = nation(spark, sf).select("src", "dst")
    ends = links.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"))
    return naive(RecursivePlan("naive", links, lambda delta, _: delta.join(ends, F.col("e_dst") == F.col("src")).select(F.col("e_src").alias("src"), "dst"), ["src", "dst"], "src"))


query("reach_naive", recursive(N, REACH, "SELECT * FROM reach"))(_naive)
query("reach_bounded_h3", recursive(N, "steps AS (SELECT src, dst, 1 AS n FROM edge UNION SELECT s.src, e.dst, n + 1 FROM steps s JOIN edge e ON e.src = s.dst WHERE n < 3)", "SELECT DISTINCT src, dst FROM steps"))(lambda spark, sf: routes.closure(nation(spark, sf), max_hops=3)[0])
query("reach_sql_h3", recursive(N, "steps AS (SELECT src, dst, 1 AS n FROM edge UNION SELECT s.src, e.dst, n + 1 FROM steps s JOIN edge e ON e.src = s.dst WHERE n < 3)", "SELECT DISTINCT src, dst FROM steps"))(lambda spark, sf: routes.closure_sql(nation(spark, sf), 3))
query("best_auto", VECTOR)(lambda spark, sf: _vectors(routes.best_path(nation(spark, sf), recursion="auto")))
query("best_auto_few", f"{VECTOR} WHERE src IN (3, 7)")(lambda spark, sf: _vectors(routes.best_path(nation(spark, sf), sources=[3, 7], recursion="auto")))
query("source_routes", VECTOR)(lambda spark, sf: _vectors(routes.source_routing(nation(spark, sf))[0].withColumn("path", shown(F.col("path")))))


def _cached(spark, sf):
    """Routes that two vertices asked for are put in a cache, which the query of all then starts from."""
    g = nation(spark, sf)
    cache = sharing.RouteCache(spark, g, Metric.sum())
    cache.put(routes.routes(g, sources=[3, 7], recursion="left")[0])
    return _vectors(routes.best_path(g, known=cache.table))


query("best_cached", VECTOR)(_cached)


def _parts(spark, sf):
    g = nation(spark, sf)
    cache = sharing.RouteCache(spark, g, Metric.sum())
    cache.put(routes.routes(g, sources=[3, 7], recursion="left")[0], parts="all")
    return cache.table.select("src", "dst", "cost")


query(
    "cached_parts",
    recursive(
        N, BEST_VECTOR, "asked AS (SELECT b.p AS p FROM best WHERE src IN (3, 7))",
        "bits AS (SELECT DISTINCT p[i] AS src, p[j] AS dst FROM asked, (SELECT unnest(range(1, 30)) AS i), (SELECT unnest(range(2, 31)) AS j) WHERE i < j AND j <= len(p))",
        "SELECT s.src, s.dst, x.b.c AS cost FROM bits s JOIN best x ON x.src = s.src AND x.dst = s.dst",
    ),
)(_parts)

# Metrics.
query("best_minimax_user", recursive(N, keyed("@loss_pct", "greatest({w}, {c})"), "SELECT src, dst, cost FROM best"))(
    lambda spark, sf: routes.routes(nation(spark, sf), Metric("worst loss", lambda: F.col("loss_pct").cast("bigint"), F.greatest), vector=False)[0]
)
query("best_average_bandwidth_h5", recursive(N.replace("SELECT src, dst, cost, delay", "SELECT src, dst, bandwidth AS cost, delay").replace("ORDER BY cost, dst", "ORDER BY pairs.cost, dst"), enumerated(), "SELECT src, dst, max(round(cost / hops, 6)) AS cost FROM paths GROUP BY src, dst"))(
    lambda spark, sf: routes.best_path(nation(spark, sf), Metric.average("bandwidth", "max"), max_hops=5).select("src", "dst", "cost")
)


def _loads(spark, sf):
    return read(spark, sf, "customer", F.col("c_nationkey").cast("bigint").alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("load"))


query(
    "best_vertex_load_inner",
    recursive(
        N.replace("edge AS", "plain AS") + ", loads AS (SELECT c_nationkey AS id, count(*) AS load FROM customer GROUP BY 1), edge AS (SELECT p.src, p.dst, CAST(l.load AS BIGINT) AS w FROM plain p JOIN loads l ON l.id = p.src)",
        keyed("@w"),
        "SELECT src, dst, CAST(cost - load AS BIGINT) AS cost FROM best JOIN loads ON loads.id = src",
    ),
)(lambda spark, sf: routes.routes(nation(spark, sf), Metric.vertex_load("load", "inner"), vertices=_loads(spark, sf), vector=False)[0].select("src", "dst", "cost"))
_WALKS = f"paths AS (SELECT src, dst, [src, dst] AS path, cost, CAST(1 AS BIGINT) AS hops FROM edge UNION ALL SELECT e.src, p.dst, list_prepend(e.src, p.path), e.cost + p.cost, p.hops + 1 FROM paths p JOIN edge e ON e.dst = p.src WHERE p.hops < 15)"
_DOUBLE = N.replace("<= 3", "<= 2")
query("best_k3_walks", recursive(_DOUBLE, _WALKS, "SELECT src, dst, row_number() OVER (PARTITION BY src, dst ORDER BY cost, hops, path) AS rank, " + SHOWN.format(p="path") + " AS path, cost FROM paths QUALIFY rank <= 3"))(lambda spark, sf: routes.best_k_paths(graphs.nation_trade(spark, sf, top=2), 3, simple=False))

# Policies.
query(
    "via_path",
    recursive(
        N, BEST_VECTOR,
        f"SELECT a.src, c.dst, {SHOWN.format(p='list_concat(list_concat(a.b.p, b.b.p[2:]), c.b.p[2:])')} AS path, a.b.c + b.b.c + c.b.c AS cost FROM best a, best b, best c WHERE a.src = 3 AND a.dst = 12 AND b.src = 12 AND b.dst = 19 AND c.src = 19 AND c.dst = 9",
    ),
)(lambda spark, sf: policy.via_path(nation(spark, sf), 3, [12, 19], 9).withColumn("path", shown(F.col("path"))))
query("path_count_walks", recursive(N, "walks AS (SELECT src, dst, 1 AS n FROM edge WHERE src = (SELECT min(src) FROM edge) UNION ALL SELECT w.src, e.dst, n + 1 FROM walks w JOIN edge e ON e.src = w.dst WHERE n < 5)", "SELECT count(*) AS paths FROM walks WHERE dst = (SELECT max(dst) FROM edge)"))(lambda spark, sf: (lambda g: monitor.path_count(g, *_ends(g), 5, "walk"))(nation(spark, sf)))
query("path_count_shortest", recursive(N, enumerated(8), "ours AS (SELECT hops, count(*) AS n FROM paths WHERE src = (SELECT min(src) FROM edge) AND dst = (SELECT max(dst) FROM edge) GROUP BY hops)", "SELECT n AS paths FROM ours WHERE hops = (SELECT min(hops) FROM ours)"))(lambda spark, sf: (lambda g: monitor.path_count(g, *_ends(g), 8, "shortest"))(nation(spark, sf)))


def greedy(kind: str, k: int = 3) -> list[str]:
    """SQL parts: best path, then best path in the graph without what the earlier ones used, k times."""
    parts = ["ends AS (SELECT min(src) AS first, max(dst) AS last FROM edge)"]
    before = "edge"
    for i in range(1, k + 1):
        vector = BEST_VECTOR.replace("best(", f"best{i}(").replace("FROM best x", f"FROM best{i} x").replace("recurring.best", f"recurring.best{i}").replace("FROM edge", f"FROM {before}").replace("JOIN edge", f"JOIN {before}")
        parts += [vector, f"found{i} AS (SELECT b FROM best{i}, ends WHERE src = ends.first AND dst = ends.last)"]
        links = f"EXISTS (SELECT 1 FROM found{i} f, (SELECT unnest(range(1, 40)) AS n) WHERE n < len(f.b.p) AND f.b.p[n] = e.src AND f.b.p[n + 1] = e.dst)"
        inner = f"EXISTS (SELECT 1 FROM found{i} f WHERE list_contains(f.b.p[2:-2], e.src) OR list_contains(f.b.p[2:-2], e.dst))"
        gone = f"{inner} OR {links} AND EXISTS (SELECT 1 FROM found{i} f WHERE len(f.b.p) = 2)" if kind == "node" else links
        parts.append(f"edge{i + 1} AS (SELECT * FROM {before} e WHERE NOT ({gone}))")
        before = f"edge{i + 1}"
    return parts


def _disjoint(k: int = 3) -> str:
    return " UNION ALL ".join(f"SELECT CAST({i} AS BIGINT) AS rank, {SHOWN.format(p='b.p')} AS path, b.c AS cost FROM found{i}" for i in range(1, k + 1))


query("disjoint_node_k3", recursive(N, *greedy("node"), _disjoint()))(lambda spark, sf: (lambda g: policy.disjoint_paths(g, *_ends(g), 3))(nation(spark, sf)))
query("disjoint_edge_k3", recursive(N, *greedy("edge"), _disjoint()))(lambda spark, sf: (lambda g: policy.disjoint_paths(g, *_ends(g), 3, kind="edge"))(nation(spark, sf)))
query("path_count_disjoint", recursive(N, *greedy("node", 4), f"SELECT count(*) AS paths FROM ({_disjoint(4)})"))(lambda spark, sf: (lambda g: monitor.path_count(g, *_ends(g), 4, "disjoint"))(nation(spark, sf)))
_BY = "banned AS (SELECT CAST(n_nationkey AS BIGINT) AS src, CAST((n_nationkey * 7 + 3) % 25 AS BIGINT) AS excluded FROM nation WHERE n_nationkey <> (n_nationkey * 7 + 3) % 25)"
query(
    "distrust",
    recursive(N, _BY, BEST_VECTOR.replace("WHERE e.src <> x.dst", "WHERE NOT EXISTS (SELECT 1 FROM banned d WHERE d.src = e.src AND d.excluded = e.dst) AND e.src <> x.dst"), f"SELECT src, dst, {SHOWN.format(p='b.p')} AS path, b.c AS cost FROM best"),
)(lambda spark, sf: policy.best_trusted(nation(spark, sf), exclusions(spark, sf).withColumnsRenamed({"src": "by", "excluded": "reporter"})).select("src", "dst", "path", "cost"))

# Sharing.
query("metric_corr_rank", recursive(graphs.HANDOFF_SQL, "ranked AS (SELECT rank() OVER (ORDER BY delay) + (count(*) OVER (PARTITION BY delay) - 1) / 2 AS d, rank() OVER (ORDER BY bandwidth) + (count(*) OVER (PARTITION BY bandwidth) - 1) / 2 AS b FROM edge)", "SELECT 'delay' AS a, 'bandwidth' AS b, round(corr(d, b), 6) AS corr FROM ranked"))(
    lambda spark, sf: sharing.metric_correlation(graphs.supplier_handoff(spark, sf), ["delay", "bandwidth"], "rank")
)
query("metric_corr_paths", recursive(N, keyed("@cost", name="short"), keyed("@bandwidth", "least({w}, {c})", ">", "max", "wide"), "SELECT 'sum(cost)' AS a, 'bottleneck(bandwidth)' AS b, round(corr(s.cost, w.cost), 6) AS corr FROM short s JOIN wide w ON w.src = s.src AND w.dst = s.dst"))(
    lambda spark, sf: sharing.path_correlation(nation(spark, sf), [Metric.sum(), Metric.bottleneck()])
)
query("share_ratio", recursive(N, BEST_VECTOR, "facts AS (SELECT src AS asker, dst, unnest(b.p[:-2]) AS spot FROM best WHERE src <= 4), tallied AS (SELECT spot, dst, count(DISTINCT asker) AS askers FROM facts GROUP BY spot, dst)", "SELECT count(*) AS used, count(*) FILTER (askers > 1) AS shared, round(count(*) FILTER (askers > 1) / count(*), 6) AS ratio FROM tallied"))(
    lambda spark, sf: sharing.share_ratio(routes.routes(nation(spark, sf))[0], list(range(5)))
)

# Dynamic networks.

def _stamped(spark, sf):
    links = dynamics.live_links(graphs.event_feed(spark, sf), "2024-01-20", "1 DAYS")
    return dynamics.stamped_best(links).select("src", "dst", "cost", "oldest_at", "expires_at")


query(
    "route_expiry",
    recursive(
        graphs.FEED_SQL, LAST_SQL, "edge AS (SELECT src, dst, cost, ts AS o, ts + INTERVAL 1 DAYS AS x FROM last WHERE up AND ts + INTERVAL 1 DAYS > TIMESTAMP '2024-01-20')",
        """best(src, dst, b) USING KEY (src, dst) AS (SELECT src, dst, min({'c': cost, 'h': CAST(1 AS BIGINT), 'p': [src, dst], 'o': o, 'x': x}) FROM edge GROUP BY src, dst
  UNION SELECT e.src, y.dst, min({'c': e.cost + y.b.c, 'h': y.b.h + 1, 'p': list_prepend(e.src, y.b.p), 'o': least(e.o, y.b.o), 'x': least(e.x, y.b.x)}) FROM best y JOIN edge e ON e.dst = y.src
  LEFT JOIN recurring.best r ON r.src = e.src AND r.dst = y.dst
  WHERE e.src <> y.dst AND (r.b IS NULL OR {'c': e.cost + y.b.c, 'h': y.b.h + 1, 'p': list_prepend(e.src, y.b.p)} < {'c': r.b.c, 'h': r.b.h, 'p': r.b.p}) GROUP BY e.src, y.dst)""",
        "SELECT src, dst, b.c AS cost, b.o AS oldest_at, b.x AS expires_at FROM best",
    ),
)(_stamped)


def _without(g):
    """Of every source its cheapest link fails."""
    return g.groupBy("src").agg(F.min_by("dst", F.struct("cost", "dst")).alias("dst")).select("src", "dst")


def _removed(spark, sf):
    g = nation(spark, sf)
    kept = dynamics.IncrementalRoutes(g)
    kept.remove(_without(g))
    return kept.state.select("src", "dst", "cost")


_LESS = N.replace("edge AS", "whole AS") + ", edge AS (SELECT src, dst, cost FROM whole QUALIFY row_number() OVER (PARTITION BY src ORDER BY cost, dst) > 1)"
query("incremental_remove", recursive(_LESS, keyed("@cost"), "SELECT src, dst, cost FROM best"))(_removed)


def _recomputed(spark, sf):
    g = nation(spark, sf)
    kept = dynamics.IncrementalRoutes(g)
    kept.remove(_without(g))
    return kept.recompute().select("src", "dst", "cost")


query("recompute_full", recursive(_LESS, keyed("@cost"), "SELECT src, dst, cost FROM best"))(_recomputed)
query(
    "route_validity",
    recursive(N, BEST_VECTOR, "gone AS (SELECT src, dst FROM edge QUALIFY row_number() OVER (PARTITION BY src ORDER BY cost, dst) = 1)", "broken AS (SELECT DISTINCT x.src, x.dst FROM best x, (SELECT unnest(range(1, 40)) AS n), gone g WHERE n < len(x.b.p) AND x.b.p[n] = g.src AND x.b.p[n + 1] = g.dst)", "SELECT count(*) AS routes, count(*) FILTER (k.src IS NULL) AS valid, round(count(*) FILTER (k.src IS NULL) / count(*), 6) AS share FROM best x LEFT JOIN broken k ON k.src = x.src AND k.dst = x.dst"),
)(lambda spark, sf: (lambda g: dynamics.route_validity(routes.routes(g)[0], g.join(_without(g), ["src", "dst"], "left_anti")))(nation(spark, sf)))

# Monitoring.
query("components", recursive(N, "ids AS (SELECT src AS id FROM edge UNION SELECT dst FROM edge), reached(id, least) USING KEY (id) AS (SELECT id, id FROM ids UNION SELECT e.b, min(x.least) FROM reached x JOIN (SELECT src AS a, dst AS b FROM edge UNION SELECT dst, src FROM edge) e ON e.a = x.id JOIN recurring.reached r ON r.id = e.b WHERE x.least < r.least GROUP BY e.b)", "SELECT id, least AS component FROM reached"))(lambda spark, sf: monitor.components(nation(spark, sf)))


def by_degree(fanout: int = 2, ttl: int = 5) -> list[str]:
    """SQL parts of the walk by degree, one per hop."""
    parts = ["degree AS (SELECT dst AS id, count(*) AS degree FROM edge GROUP BY dst)", "walked0 AS (SELECT CAST(0 AS BIGINT) AS id, CAST(0 AS BIGINT) AS hop)"]
    for h in range(1, ttl + 1):
        known = " UNION ALL ".join(f"SELECT id FROM walked{i}" for i in range(h))
        parts.append(f"sent{h} AS (SELECT e.src, e.dst FROM walked{h - 1} w JOIN edge e ON e.src = w.id JOIN degree d ON d.id = e.dst WHERE e.dst NOT IN ({known}) QUALIFY row_number() OVER (PARTITION BY e.src ORDER BY d.degree DESC, e.dst) <= {fanout})")
        parts.append(f"walked{h} AS (SELECT DISTINCT dst AS id, CAST({h} AS BIGINT) AS hop FROM sent{h})")
    return parts


query("degree_walk", recursive(O, *by_degree(), " UNION ALL ".join(f"SELECT id, hop FROM walked{h}" for h in range(6))))(lambda spark, sf: monitor.degree_walk(graphs.overlay(spark, sf), 0, 2, 5)[0])

# Crawl.
_WORKER = f"{scattered_sql('host')} % 8"
_SEEDS = "seeds AS (SELECT min(page_id) AS page_id FROM links GROUP BY host)"
_ALL = "fetched AS (SELECT page_id, CAST(0 AS BIGINT) AS depth FROM seeds UNION SELECT DISTINCT y.page_id, f.depth + 1 FROM fetched f JOIN links x ON x.page_id = f.page_id JOIN links y ON y.anchor = x.anchor WHERE f.depth < 12)"


def _crawled(spark, sf, **options):
    links = graphs.page_links(spark, sf).persist()
    pages = links.select("page_id", "host").distinct().persist()
    return crawl.crawl(links.select("page_id", "anchor"), pages, pages.groupBy("host").agg(F.min("page_id").alias("page_id")), **options)


query("crawl_partition_load", recursive(graphs.ANCHOR_SQL, _SEEDS, _ALL, f"SELECT worker, count(*) AS pages FROM (SELECT DISTINCT l.page_id, {_WORKER} AS worker FROM fetched f JOIN links l ON l.page_id = f.page_id) GROUP BY worker"))(lambda spark, sf: crawl.partition_load(_crawled(spark, sf)))
query(
    "crawl_focused",
    recursive(
        graphs.ANCHOR_SQL.replace("links AS", "every AS") + ", links AS (SELECT * FROM every WHERE page_id % 3 <> 0)",
        "seeds AS (SELECT page_id FROM (SELECT min(page_id) AS page_id FROM every GROUP BY host) WHERE page_id % 3 <> 0)", _ALL, "SELECT page_id, min(depth) AS depth FROM fetched GROUP BY page_id",
    ),
)(lambda spark, sf: _crawled(spark, sf, focus=F.col("page_id") % 3 != 0).select("page_id", "depth"))
query(
    "crawl_proximity",
    """WITH parts AS (SELECT vec_id, label, generate_subscripts(embedding, 1) AS pos, unnest(embedding) AS x FROM embeddings),
mean AS (SELECT label, pos, round(avg(CAST(x AS DOUBLE)), 4) AS x FROM parts GROUP BY label, pos),
far AS (SELECT p.vec_id, m.label, sum((CAST(p.x AS DOUBLE) - m.x) * (CAST(p.x AS DOUBLE) - m.x)) AS d FROM parts p JOIN mean m ON m.pos = p.pos GROUP BY p.vec_id, m.label)
SELECT vec_id AS page_id, CAST(arg_min(label, d) AS BIGINT) AS worker FROM far GROUP BY vec_id""",
)(lambda spark, sf: (lambda e: crawl.workers_by_proximity(e.select(F.col("vec_id").alias("page_id"), "vector"), crawl.centroids_of(e)))(read(spark, sf, "embeddings", "vec_id", F.col("embedding").alias("vector"), F.col("label").cast("bigint").alias("worker"))))

# Datalog.
query("datalog_auto", recursive(N, keyed("@cost"), "SELECT src, dst, cost FROM best WHERE src = 3"))(
    lambda spark, sf: engine(spark, sf).run("#include routes #include cheapest ?- cheapest(3, B, C, P).").select(F.lit(3).cast("bigint").alias("src"), F.col("B").alias("dst"), F.col("C").alias("cost"))
)
query("datalog_widest", recursive(N, keyed("@bandwidth", "least({w}, {c})", ">", "max"), "SELECT src, dst, cost FROM best"))(
    lambda spark, sf: engine(spark, sf).register("edge", nation(spark, sf).select("src", "dst", F.col("bandwidth").alias("cost"))).run("#include widest ?- widest(A, B, C, V).").select(F.col("A").alias("src"), F.col("B").alias("dst"), F.col("C").alias("cost"))
)
_FREE = "free AS (SELECT src, dst FROM edge e WHERE NOT EXISTS (SELECT 1 FROM banned b WHERE b.src = e.src AND b.excluded = e.dst))"
query("datalog_negation", recursive(N, _BY, REACH, _FREE, REACH.replace("reach", "open").replace("edge", "free"), "SELECT src, dst FROM reach EXCEPT SELECT src, dst FROM open"))(
    lambda spark, sf: engine(spark, sf).run("free(@A, B) :- edge(A, B, _), ~banned(A, B). open(@A, B) :+ free(A, B). #include reach cut(@A, B) :- linked(A, B), ~open(A, B). ?- cut(A, B).").select(F.col("A").alias("src"), F.col("B").alias("dst"))
)
_SINGLE = N.replace("<= 3", "<= 1")
query(
    "datalog_policy",
    recursive(_SINGLE, _BY, enumerated(25), f"SELECT src, dst, {SHOWN.format(p='path')} AS path, cost FROM paths p WHERE NOT EXISTS (SELECT 1 FROM banned b WHERE b.src = p.src AND list_contains(p.path, b.excluded))"),
)(lambda spark, sf: engine(spark, sf).register("edge", graphs.nation_trade(spark, sf, top=1).select("src", "dst", "cost"), "src").run("#include routes #include permitted ?- permitted(A, B, V, C).").select(F.col("A").alias("src"), F.col("B").alias("dst"), shown(F.col("V")).alias("path"), F.col("C").alias("cost")))
query("datalog_aggregates", recursive(N, keyed("@cost"), "SELECT src, count(*) AS ends, CAST(sum(cost) AS BIGINT) AS total, max(cost) AS farthest FROM best GROUP BY src"))(
    lambda spark, sf: engine(spark, sf).run("#include routes #include cheapest profile(@A, count<B>, sum<C>, max<C>) :- cheapest(A, B, C, V). ?- profile(A, B, S, M).").select(F.col("A").alias("src"), F.col("B").alias("ends"), F.col("S").alias("total"), F.col("M").alias("farthest"))
)
