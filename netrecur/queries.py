"""Registered queries of the network operators, each with an equal SQL text where SQL can express it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netrecur.functions.hashing import scattered_sql
from netrecur.functions.metrics import Metric
from netrecur.functions.vectors import shown
from netrecur.operators import crawl, dynamics, monitor, overlay, policy, routes, search, sharing, workloads
from netrecur.plans.datalog import Engine
from netrecur.plans.storage import new_path
from netrecur.sources import graphs
from netrecur.sources.tables import read
from netrecur.streaming import links

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}

STEPS = 5
SHOWN = "array_to_string(list_transform({p}, lambda v: CAST(v AS VARCHAR)), '>')"
REACH = "reach AS (SELECT src, dst FROM edge UNION SELECT e.src, r.dst FROM reach r JOIN edge e ON e.dst = r.src)"


def enumerated(hops: int = STEPS) -> str:
    return f"""paths AS (SELECT src, dst, [src, dst] AS path, cost, CAST(1 AS BIGINT) AS hops FROM edge
  UNION ALL SELECT e.src, p.dst, list_prepend(e.src, p.path), e.cost + p.cost, p.hops + 1 FROM paths p JOIN edge e ON e.dst = p.src
  WHERE NOT list_contains(p.path, e.src) AND p.hops < {hops})"""


def keyed(value: str, combine: str = "{w} + {c}", better: str = "<", least: str = "min", name: str = "best") -> str:
    """Keyed recursion: the best value of every pair."""
    new = combine.format(w=value.replace("@", "e."), c="b.cost")
    return f"""{name}(src, dst, cost) USING KEY (src, dst) AS (SELECT src, dst, {least}({value.replace("@", "")}) FROM edge GROUP BY src, dst
  UNION SELECT e.src, b.dst, {least}({new}) FROM {name} b JOIN edge e ON e.dst = b.src LEFT JOIN recurring.{name} r ON r.src = e.src AND r.dst = b.dst
  WHERE e.src <> b.dst AND (r.cost IS NULL OR {new} {better} r.cost) GROUP BY e.src, b.dst)"""


BEST_VECTOR = """best(src, dst, b) USING KEY (src, dst) AS (SELECT src, dst, min({'c': cost, 'h': CAST(1 AS BIGINT), 'p': [src, dst]}) FROM edge GROUP BY src, dst
  UNION SELECT e.src, x.dst, min({'c': e.cost + x.b.c, 'h': x.b.h + 1, 'p': list_prepend(e.src, x.b.p)}) FROM best x JOIN edge e ON e.dst = x.src
  LEFT JOIN recurring.best r ON r.src = e.src AND r.dst = x.dst
  WHERE e.src <> x.dst AND (r.b IS NULL OR {'c': e.cost + x.b.c, 'h': x.b.h + 1, 'p': list_prepend(e.src, x.b.p)} < r.b) GROUP BY e.src, x.dst)"""
VERTICES = "ids AS (SELECT src AS id FROM edge UNION SELECT dst FROM edge)"


def askers(n: int) -> str:
    return f"{VERTICES}, askers AS (SELECT id FROM ids ORDER BY id * 7919 % (SELECT count(*) FROM ids), id LIMIT {n})"


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


def recursive(*parts: str) -> str:
    return "WITH RECURSIVE " + ", ".join(p.strip() for p in parts[:-1]) + "\n" + parts[-1]


def nation(spark: SparkSession, sf: str) -> DataFrame:
    return graphs.nation_trade(spark, sf).persist()


N, O = graphs.NATION_SQL, graphs.OVERLAY_SQL
PAIR = ("src", "dst")

# Reachability.
for _name, _options, _where in (
    ("reach_pairs", {}, ""),
    ("reach_bound_source", {"sources": [3], "recursion": "left"}, "WHERE src = 3"),
    ("reach_bound_dest", {"dests": [12]}, "WHERE dst = 12"),
    ("reach_both", {"sources": [3], "dests": [12], "restrict": "both"}, "WHERE src = 3 AND dst = 12"),
    ("reach_magic", {"sources": [3, 7], "restrict": "source"}, "WHERE src IN (3, 7)"),
    ("reach_square_nation", {"recursion": "square"}, ""),
):
    query(_name, recursive(N, REACH, f"SELECT * FROM reach {_where}"))(lambda spark, sf, o=_options: routes.closure(nation(spark, sf), **o)[0])

ORDERS = graphs.ORDER_SQL
query("reach_right", recursive(ORDERS, REACH, "SELECT * FROM reach"))(lambda spark, sf: routes.closure(graphs.order_chain(spark, sf))[0])
query("reach_left", recursive(ORDERS, REACH, "SELECT * FROM reach"))(lambda spark, sf: routes.closure(graphs.order_chain(spark, sf), recursion="left")[0])
query("reach_square", recursive(graphs.EVENT_SQL, REACH, "SELECT * FROM reach"))(lambda spark, sf: routes.closure_of_groups(graphs.event_chain(spark, sf), "user_id"))

# Paths.
query("paths_simple_h4", recursive(N, enumerated(4), f"SELECT src, dst, {SHOWN.format(p='path')} AS path, cost, hops FROM paths"))(
    lambda spark, sf: routes.all_paths(nation(spark, sf), max_hops=4).select("src", "dst", shown(F.col("path")).alias("path"), "cost", F.col("hops").cast("bigint").alias("hops"))
)
_VECTOR_SQL = recursive(N, BEST_VECTOR, f"SELECT src, dst, {SHOWN.format(p='b.p')} AS path, b.c AS cost, b.h AS hops FROM best")


def _vectors(found: DataFrame) -> DataFrame:
    return found.select("src", "dst", "path", "cost", F.col("hops").cast("bigint").alias("hops"))


query("best_sum", _VECTOR_SQL)(lambda spark, sf: _vectors(routes.best_path(nation(spark, sf))))
query("best_left", _VECTOR_SQL)(lambda spark, sf: _vectors(routes.best_path(nation(spark, sf), recursion="left")))
query("best_square", _VECTOR_SQL)(lambda spark, sf: _vectors(routes.best_path(nation(spark, sf), recursion="square")))
for _name, _options, _where in (
    ("best_magic_source", {"sources": [3, 7], "restrict": "source"}, "src IN (3, 7)"),
    ("best_magic_dest", {"dests": [9, 12], "restrict": "dest"}, "dst IN (9, 12)"),
    ("best_magic_both", {"sources": [3, 7], "dests": [9, 12], "restrict": "both", "recursion": "left"}, "src IN (3, 7) AND dst IN (9, 12)"),
):
    query(_name, f"{_VECTOR_SQL} WHERE {_where}")(lambda spark, sf, o=_options: _vectors(routes.best_path(nation(spark, sf), **o)))
query("qos_bound", f"{_VECTOR_SQL} WHERE b.c < 400000")(lambda spark, sf: _vectors(routes.best_path(nation(spark, sf), bound=400000)))
query("best_hops", recursive(O, keyed("CAST(1 AS BIGINT)"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: routes.routes(graphs.overlay(spark, sf), Metric.hops(), vector=False)[0])
query("best_delay", recursive(O, keyed("@delay"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: routes.routes(graphs.overlay(spark, sf), Metric.sum("delay"), recursion="left", vector=False)[0])
query("best_loss", recursive(N, keyed("@loss_pct"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: routes.routes(nation(spark, sf), Metric.sum("loss_pct"), vector=False)[0])
query("best_bottleneck", recursive(N, keyed("@bandwidth", "least({w}, {c})", ">", "max"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: routes.routes(nation(spark, sf), Metric.bottleneck(), vector=False)[0])
query("best_bottleneck_vector", recursive(N, keyed("@bandwidth", "least({w}, {c})", ">", "max"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: routes.best_path(nation(spark, sf), Metric.bottleneck()).select("src", "dst", "cost"))
query(
    "best_vertex_load",
    recursive(
        N.replace("edge AS", "plain AS") + ", loads AS (SELECT c_nationkey AS id, count(*) AS load FROM customer GROUP BY 1), edge AS (SELECT p.src, p.dst, CAST(l.load AS BIGINT) AS w FROM plain p JOIN loads l ON l.id = p.src)",
        keyed("@w"),
        "SELECT src, dst, CAST(cost + load AS BIGINT) AS cost FROM best JOIN loads ON loads.id = dst",
    ),
)(lambda spark, sf: routes.routes(nation(spark, sf), Metric.vertex_load("load"), vertices=read(spark, sf, "customer", F.col("c_nationkey").cast("bigint").alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("load")), vector=False)[0].select("src", "dst", "cost"))
query("best_average_h5", recursive(N, enumerated(), "SELECT src, dst, min(round(cost / hops, 6)) AS cost FROM paths GROUP BY src, dst"))(lambda spark, sf: routes.best_path(nation(spark, sf), Metric.average(), max_hops=STEPS).select("src", "dst", "cost"))
_RANKED = f"ranked AS (SELECT src, dst, row_number() OVER (PARTITION BY src, dst ORDER BY cost, hops, path) AS rank, {SHOWN.format(p='path')} AS path, cost FROM paths)"
query("best_k3", recursive(N, enumerated(7), _RANKED, "SELECT * FROM ranked WHERE rank <= 3"))(lambda spark, sf: routes.best_k_paths(nation(spark, sf), 3, max_hops=7))
query("any_path", recursive(N.replace("SELECT src, dst, cost, delay", "SELECT src, dst, CAST(1 AS BIGINT) AS cost, delay").replace("ORDER BY cost, dst", "ORDER BY pairs.cost, dst"), BEST_VECTOR, f"SELECT src, dst, {SHOWN.format(p='b.p')} AS path, b.h AS hops FROM best"))(lambda spark, sf: routes.any_path(nation(spark, sf)))
_HOPS_SQL = recursive(
    N, keyed("@cost"),
    """offers AS (SELECT src, dst, dst AS next_hop, cost FROM edge UNION SELECT e.src, b.dst, e.dst, e.cost + b.cost FROM edge e JOIN best b ON b.src = e.dst WHERE e.src <> b.dst)""",
    "SELECT o.src, o.dst, o.next_hop, o.cost FROM offers o JOIN best b ON b.src = o.src AND b.dst = o.dst AND b.cost = o.cost",
)
query("dv_next_hop", _HOPS_SQL)(lambda spark, sf: routes.distance_vector(nation(spark, sf)))
query("dv_batched", recursive(N, keyed("@cost"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: routes.distance_vector_batched(nation(spark, sf))[0])
query("dv_central", recursive(N, keyed("@cost"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: routes.routes(nation(spark, sf), vector=False, execution="central")[0])

# Policies: nation n excludes (n * 7 + 3) % 25.
_BANNED = "banned AS (SELECT CAST(n_nationkey AS BIGINT) AS src, CAST((n_nationkey * 7 + 3) % 25 AS BIGINT) AS excluded FROM nation WHERE n_nationkey <> (n_nationkey * 7 + 3) % 25)"
_PATH_ROW = f"src, dst, {SHOWN.format(p='path')} AS path, cost"


def exclusions(spark: SparkSession, sf: str) -> DataFrame:
    ids = read(spark, sf, "nation", F.col("n_nationkey").cast("bigint").alias("src"))
    return ids.withColumn("excluded", (F.col("src") * 7 + 3) % 25).where("src != excluded")


def _rows(found: DataFrame) -> DataFrame:
    return found.select("src", "dst", shown(F.col("path")).alias("path"), "cost")


def _listed(spark, sf):
    return routes.all_paths(nation(spark, sf), max_hops=STEPS)


query("policy_all", recursive(N, _BANNED, enumerated(), f"SELECT {_PATH_ROW} FROM paths p WHERE NOT EXISTS (SELECT 1 FROM banned b WHERE b.src = p.src AND list_contains(p.path, b.excluded))"))(lambda spark, sf: _rows(policy.permitted_paths(_listed(spark, sf), exclusions(spark, sf))))
query("policy_per_pair", recursive(N, _BANNED, enumerated(), f"SELECT {_PATH_ROW} FROM paths p WHERE EXISTS (SELECT 1 FROM banned b WHERE b.src = p.src AND NOT list_contains(p.path, b.excluded))"))(lambda spark, sf: _rows(policy.permitted_paths(_listed(spark, sf), exclusions(spark, sf), mode="per_pair")))
query("policy_transit", recursive(N, _BANNED, enumerated(), f"SELECT {_PATH_ROW} FROM paths p WHERE NOT EXISTS (SELECT 1 FROM banned b WHERE list_position(p.path, b.src) > 0 AND list_position(p.path, b.excluded) > list_position(p.path, b.src))"))(lambda spark, sf: _rows(policy.permitted_paths(_listed(spark, sf), exclusions(spark, sf), scope="transit")))
query(
    "policy_best",
    recursive(
        N, _BANNED,
        """best(src, dst, cost) USING KEY (src, dst) AS (SELECT e.src, e.dst, min(e.cost) FROM edge e WHERE NOT EXISTS (SELECT 1 FROM banned b WHERE b.src = e.src AND b.excluded = e.dst) GROUP BY e.src, e.dst
  UNION SELECT x.src, e.dst, min(x.cost + e.cost) FROM best x JOIN edge e ON e.src = x.dst LEFT JOIN recurring.best r ON r.src = x.src AND r.dst = e.dst
  WHERE x.src <> e.dst AND (r.cost IS NULL OR x.cost + e.cost < r.cost) AND NOT EXISTS (SELECT 1 FROM banned b WHERE b.src = x.src AND b.excluded = e.dst) GROUP BY x.src, e.dst)""",
        "SELECT src, dst, cost FROM best",
    ),
)(lambda spark, sf: policy.best_permitted(nation(spark, sf), exclusions(spark, sf)).select("src", "dst", "cost"))
query("must_pass_any", recursive(N, enumerated(), f"SELECT {_PATH_ROW} FROM paths WHERE list_has_any(path, [3, 7])"))(lambda spark, sf: _rows(policy.must_pass(_listed(spark, sf), [3, 7])))
query("must_pass_all", recursive(N, enumerated(), f"SELECT {_PATH_ROW} FROM paths WHERE list_has_all(path, [3, 7])"))(lambda spark, sf: _rows(policy.must_pass(_listed(spark, sf), [3, 7], "all")))


def _ends(g: DataFrame) -> tuple[int, int]:
    row = g.agg(F.min("src").alias("a"), F.max("dst").alias("b")).first()
    return row["a"], row["b"]



# Sharing.
query("merged_short_wide", recursive(N, keyed("@cost", name="short"), keyed("@bandwidth", "least({w}, {c})", ">", "max", "wide"), "SELECT src, dst, 'sum(cost)' AS metric, cost FROM short UNION ALL SELECT src, dst, 'bottleneck(bandwidth)', cost FROM wide"))(
    lambda spark, sf: sharing.merged_best_paths(nation(spark, sf), [Metric.sum(), Metric.bottleneck()])[0]
)
query("metric_corr", recursive(graphs.HANDOFF_SQL, "SELECT 'delay' AS a, 'bandwidth' AS b, round(corr(delay, bandwidth), 6) AS corr FROM edge"))(lambda spark, sf: sharing.metric_correlation(graphs.supplier_handoff(spark, sf), ["delay", "bandwidth"]))
LAYERS = "layers AS (SELECT y.cost AS round, x.dst AS goal, y.src AS origin FROM best x JOIN edge e ON e.dst = x.src JOIN best y ON y.src = e.src AND y.dst = x.dst AND y.cost = x.cost + 1)"
query("ledger_right", recursive(O, keyed("CAST(1 AS BIGINT)"), LAYERS, "SELECT round, count(*) AS shipped FROM layers GROUP BY round"))(
    lambda spark, sf: routes.routes(graphs.overlay(spark, sf), Metric.hops(), vector=False)[1].frame(spark).where("round > 1 and shipped > 0").select(F.col("round").cast("bigint").alias("round"), "shipped")
)
# The overlay is undirected, so left messages of an asker are the right messages towards it.
query(
    "askers_overhead",
    recursive(
        O, askers(20), keyed("CAST(1 AS BIGINT)"), LAYERS,
        """few AS (SELECT count(*) AS shipped FROM layers WHERE goal IN (SELECT id FROM askers)), found AS (SELECT count(*) AS n FROM best WHERE src IN (SELECT id FROM askers)), whole AS (SELECT count(*) AS shipped FROM layers)""",
        "SELECT 'right' AS plan, whole.shipped AS messages FROM whole UNION ALL SELECT 'left_none', few.shipped FROM few UNION ALL SELECT 'left_all', few.shipped + found.n FROM few, found",
    ),
)(lambda spark, sf: workloads.overhead_by_askers(graphs.overlay(spark, sf), [20])[0].select("plan", "messages"))
# Sketches of few ids count exactly: no vertex of this graph reaches more than a few dozen.
query("reach_sketch", recursive(ORDERS, REACH, "SELECT src AS id, count(*) AS reach FROM reach GROUP BY src"))(lambda spark, sf: sharing.reach_count(graphs.order_chain(spark, sf)))

# Dynamic networks.
_AS_OF = "2024-01-20"
LAST_SQL = _LAST = f"last AS (SELECT src, dst, cost, up, ts FROM feed WHERE ts <= TIMESTAMP '{_AS_OF}' QUALIFY row_number() OVER (PARTITION BY src, dst ORDER BY ts DESC, event_id DESC) = 1)"
_LIVE = f"live AS (SELECT src, dst, cost, ts AS seen_at, ts + INTERVAL 5 DAYS AS expires_at FROM last WHERE up AND ts + INTERVAL 5 DAYS > TIMESTAMP '{_AS_OF}')"
query("live_links_asof", recursive(graphs.FEED_SQL, _LAST, _LIVE, "SELECT * FROM live"))(lambda spark, sf: dynamics.live_links(graphs.event_feed(spark, sf), _AS_OF, "5 DAYS"))
_HELD = f"held AS (SELECT src, dst, max(ts) AS up_ts FROM feed WHERE up AND ts <= TIMESTAMP '{_AS_OF}' GROUP BY src, dst), both_ends AS (SELECT h.*, l.up FROM held h JOIN last l USING (src, dst))"
_SWEEP = " UNION ALL ".join(
    f"SELECT '{d} DAYS' AS ttl, count(*) FILTER (up_ts + INTERVAL {d} DAYS > TIMESTAMP '{_AS_OF}') AS alive, count(*) FILTER (up_ts + INTERVAL {d} DAYS > TIMESTAMP '{_AS_OF}' AND NOT up) AS stale, CAST(ceil(count(*) FILTER (up_ts + INTERVAL {d} DAYS > TIMESTAMP '{_AS_OF}') / {d}) AS BIGINT) AS renewals FROM both_ends"
    for d in (1, 2, 5, 10)
)
query("ttl_sweep", recursive(graphs.FEED_SQL, _LAST, _HELD, _SWEEP))(lambda spark, sf: dynamics.ttl_sweep(graphs.event_feed(spark, sf), _AS_OF, [f"{d} DAYS" for d in (1, 2, 5, 10)]))
query(
    "incremental_equals_full",
    recursive(N, "more AS (SELECT src, dst, cost FROM edge UNION ALL SELECT dst, src, cost * 2 FROM edge)", keyed("@cost").replace(" edge", " more"), "SELECT src, dst, cost FROM best"),
)(lambda spark, sf: _incremental(nation(spark, sf)))


def _incremental(g: DataFrame) -> DataFrame:
    """Back links at twice the cost come, go and come again: routes after each change by local work only."""
    back = g.select(F.col("dst").alias("src"), F.col("src").alias("dst"), (F.col("cost") * 2).alias("cost"))
    kept = dynamics.IncrementalRoutes(g)
    kept.apply_inserts(back)
    # A back link that has a forward twin is one link with it; only the others go.
    kept.remove(back.join(g.select("src", "dst"), ["src", "dst"], "left_anti"))
    kept.update(g.select("src", "dst", "cost"))
    kept.apply_inserts(back)
    return kept.state.select("src", "dst", "cost")


_LAST_ALL = "SELECT src, dst, cost, up, event_id FROM feed QUALIFY row_number() OVER (PARTITION BY src, dst ORDER BY ts DESC, event_id DESC) = 1"
query("stream_last_reports", recursive(graphs.FEED_SQL, _LAST_ALL))(
    lambda spark, sf: links.last_reports(links.link_stream(spark, sf, files="events.parquet"), new_path(spark, "stream")).select("src", "dst", "cost", "up", "event_id")
)

# Monitoring.
query("diameter", recursive(N, keyed("CAST(1 AS BIGINT)"), "SELECT max(cost) AS diameter FROM best"))(lambda spark, sf: monitor.diameter(nation(spark, sf)))
query("avg_path_length", recursive(N, keyed("CAST(1 AS BIGINT)"), "SELECT round(avg(cost), 6) AS avg_hops, count(*) AS pairs FROM best"))(lambda spark, sf: monitor.average_path_length(nation(spark, sf)))
query("path_count_h5", recursive(N, enumerated(), "SELECT count(*) AS paths FROM paths WHERE src = (SELECT min(src) FROM edge) AND dst = (SELECT max(dst) FROM edge)"))(lambda spark, sf: (lambda g: monitor.path_count(g, *_ends(g), STEPS))(nation(spark, sf)))
WITHIN = "steps AS (SELECT id AS src, id, CAST(0 AS BIGINT) AS hops FROM ids UNION SELECT s.src, e.dst, s.hops + 1 FROM steps s JOIN edge e ON e.src = s.id WHERE s.hops < 2), within2 AS (SELECT src, id, min(hops) AS hops FROM steps GROUP BY src, id)"
query("horizon_h2", recursive(O, VERTICES, WITHIN, "SELECT * FROM within2"))(lambda spark, sf: monitor.horizon(graphs.overlay(spark, sf), 2))
PEERS = "files AS (SELECT CAST(i.id AS BIGINT) AS id, r.item FROM ids i JOIN replica r ON r.peer = 'src' || (i.id % 25))"


def peer_vertices(spark: SparkSession, sf: str, g: DataFrame) -> DataFrame:
    """(id, item): vertex id shares what source id % 25 holds; sources from 20 on do not exist, so a fifth are free-loaders."""
    # The overlay has at most a thousand vertices.
    return F.broadcast(monitor.vertices_of(g)).join(graphs.peer_files(spark, sf), F.col("peer") == F.concat(F.lit("src"), F.col("id") % 25)).select("id", "item")


def _horizon_stats(spark, sf):
    g = graphs.overlay(spark, sf).persist()
    return monitor.horizon_stats(monitor.horizon(g, 2), peer_vertices(spark, sf, g))


query(
    "horizon_stats",
    recursive(
        O, VERTICES, WITHIN, graphs.FILES_SQL, PEERS, "held AS (SELECT id, count(*) AS n FROM files GROUP BY id)",
        "SELECT src, count(*) AS peers, CAST(sum(coalesce(n, 0)) AS BIGINT) AS files, count(*) FILTER (coalesce(n, 0) = 0) AS free_loaders, round(avg(coalesce(n, 0)), 6) AS avg_files FROM within2 LEFT JOIN held USING (id) GROUP BY src",
    ),
)(_horizon_stats)


def _popular(spark, sf):
    g = graphs.overlay(spark, sf).persist()
    return monitor.popular_files(monitor.horizon(g, 1), peer_vertices(spark, sf, g), 3)


query(
    "popular_files",
    recursive(
        O, VERTICES, graphs.FILES_SQL, PEERS,
        "near AS (SELECT id AS src, id FROM ids UNION SELECT src, dst FROM edge), counted AS (SELECT src, item, count(DISTINCT n.id) AS peers FROM near n JOIN files f ON f.id = n.id GROUP BY src, item)",
        "SELECT src, row_number() OVER (PARTITION BY src ORDER BY peers DESC, item) AS rank, item, peers FROM counted QUALIFY rank <= 3",
    ),
)(_popular)
query("flood_ttl3", recursive(O, "reached AS (SELECT CAST(0 AS BIGINT) AS id, CAST(0 AS BIGINT) AS hop UNION SELECT e.dst, r.hop + 1 FROM reached r JOIN edge e ON e.src = r.id WHERE r.hop < 3)", "SELECT id, min(hop) AS hop FROM reached GROUP BY id"))(lambda spark, sf: monitor.flood(graphs.overlay(spark, sf), 0, 3)[0])

# Structured overlay.
_KEYS = "asked AS (SELECT id AS start, id * 48271 % 65536 AS key FROM ring)"
_OWNED = "owned AS (SELECT a.start, a.key, coalesce((SELECT min({'p': position, 'id': id}) FROM ring WHERE position >= a.key), (SELECT min({'p': position, 'id': id}) FROM ring)).id AS owner FROM asked a)"


def _asked(ring: DataFrame) -> DataFrame:
    return ring.select(F.col("id").alias("start"), (F.col("id") * 48271 % 65536).cast("bigint").alias("key"))


query("dht_owner", recursive(graphs.RING_SQL, _KEYS, _OWNED, "SELECT start, key, owner FROM owned"))(lambda spark, sf: (lambda r: overlay.owner_of(_asked(r), r).select("start", "key", "owner"))(graphs.ring(spark, sf).persist()))


def _owner(ring: str) -> str:
    return f"coalesce((SELECT min({{'p': position, 'id': id}}) FROM {ring} WHERE position >= a.key), (SELECT min({{'p': position, 'id': id}}) FROM {ring})).id"


_FINGERS = f"reach AS (SELECT id, (position + CAST(1 << j AS BIGINT)) % 65536 AS key FROM ring, (SELECT unnest(range(16)) AS j)), pointed AS (SELECT DISTINCT a.id AS src, {_owner('ring')} AS dst FROM reach a), finger AS (SELECT p.src, p.dst, r.position AS place FROM pointed p JOIN ring r ON r.id = p.dst WHERE p.src <> p.dst)"
query(
    "dht_lookup_hops",
    recursive(
        graphs.RING_SQL, _KEYS, _OWNED, _FINGERS,
        """look AS (SELECT o.start, o.key, o.owner, r.position AS goal, o.start AS spot, CAST(0 AS BIGINT) AS hops FROM owned o JOIN ring r ON r.id = o.owner
  UNION ALL SELECT l.start, l.key, l.owner, l.goal, arg_min(f.dst, (l.goal - f.place + 65536) % 65536), l.hops + 1 FROM look l JOIN ring h ON h.id = l.spot JOIN finger f ON f.src = l.spot
  WHERE l.spot <> l.owner AND (f.place - h.position + 65536) % 65536 <= (l.goal - h.position + 65536) % 65536 GROUP BY l.start, l.key, l.owner, l.goal, l.hops)""",
        "SELECT start, key, owner, hops FROM look WHERE spot = owner",
    ),
)(lambda spark, sf: (lambda r: overlay.ring_lookup(r, overlay.fingers(r), _asked(r)))(graphs.ring(spark, sf).persist()))
query(
    "dht_rebalance",
    recursive(graphs.RING_SQL, _KEYS, "later AS (SELECT * FROM ring WHERE NOT id * 31 % 100 < 20)", f"both_owners AS (SELECT key, {_owner('ring')} AS old, {_owner('later')} AS new FROM (SELECT DISTINCT key FROM asked) a)", "SELECT key, old, new FROM both_owners WHERE old <> new"),
)(lambda spark, sf: (lambda r: overlay.rebalance(r, overlay.survivors(r, 20), _asked(r)))(graphs.ring(spark, sf).persist()))


def _resilience(spark, sf):
    r = graphs.ring(spark, sf).persist()
    links = overlay.fingers(r).select("src", "dst").persist()
    gone = r.where(F.col("id") * 31 % 100 < 20).select("id")
    pairs = r.select(F.col("id").alias("src"), (F.col("id") * 7 % F.lit(r.count()) + 1).alias("dst")).where("src != dst")
    return monitor.resilience(links, gone, pairs, 4)


query(
    "dht_resilience",
    recursive(
        graphs.RING_SQL, _FINGERS, "lost AS (SELECT id FROM ring WHERE id * 31 % 100 < 20)", "live AS (SELECT src, dst FROM finger WHERE src NOT IN (SELECT id FROM lost) AND dst NOT IN (SELECT id FROM lost))",
        "wanted AS (SELECT id AS src, id * 7 % (SELECT count(*) FROM ring) + 1 AS dst FROM ring), pairs AS (SELECT DISTINCT src, dst FROM wanted WHERE src <> dst AND src NOT IN (SELECT id FROM lost) AND dst NOT IN (SELECT id FROM lost))",
        "w1 AS (SELECT p.src, l.dst AS spot, count(*) AS n FROM (SELECT DISTINCT src FROM pairs) p JOIN live l ON l.src = p.src GROUP BY p.src, l.dst)",
        *(f"w{k} AS (SELECT w.src, l.dst AS spot, sum(n) AS n FROM w{k - 1} w JOIN live l ON l.src = w.spot GROUP BY w.src, l.dst)" for k in (2, 3, 4)),
        "walks AS (SELECT src, spot, sum(n) AS n FROM (SELECT * FROM w1 UNION ALL SELECT * FROM w2 UNION ALL SELECT * FROM w3 UNION ALL SELECT * FROM w4) GROUP BY src, spot)",
        "SELECT p.src, p.dst, CAST(coalesce(w.n, 0) AS BIGINT) AS live_paths, coalesce(w.n, 0) > 0 AS routable FROM pairs p LEFT JOIN walks w ON w.src = p.src AND w.spot = p.dst",
    ),
)(_resilience)

# Crawl.
_SEEDS = "seeds AS (SELECT min(page_id) AS page_id FROM links GROUP BY host)"


def _crawl(spark, sf, **options):
    links = graphs.page_links(spark, sf).persist()
    pages = links.select("page_id", "host").distinct().persist()
    return crawl.crawl(links.select("page_id", "anchor"), pages, pages.groupBy("host").agg(F.min("page_id").alias("page_id")), **options)


query(
    "crawl_depth",
    recursive(
        graphs.ANCHOR_SQL, _SEEDS,
        "fetched AS (SELECT page_id, CAST(0 AS BIGINT) AS depth FROM seeds UNION SELECT DISTINCT y.page_id, f.depth + 1 FROM fetched f JOIN links x ON x.page_id = f.page_id JOIN links y ON y.anchor = x.anchor WHERE f.depth < 12)",
        "SELECT page_id, min(depth) AS depth FROM fetched GROUP BY page_id",
    ),
)(lambda spark, sf: _crawl(spark, sf).select("page_id", "depth"))
query("crawl_rate_limited")(lambda spark, sf: _crawl(spark, sf, per_host_limit=2))

# Search.
POSTING = "posting AS (SELECT DISTINCT unnest(list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^a-z]+'), lambda t: t <> '')) AS term, md5(coalesce(text, '')) AS item FROM documents)"
_TEXTS = "texts AS (SELECT 'b' || item_id AS query, text FROM benchmark UNION ALL SELECT 'd' || doc_id, text FROM documents WHERE doc_id % 100 = 0)"
ASK = _TEXTS + ", asks AS (SELECT query, unnest(first) AS term FROM (SELECT query, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^a-z]+'), lambda t: t <> '') AS w, list_slice(list_filter(w, lambda t, i: list_position(w, t) = i), 1, 3) AS first FROM texts))"


def indexed(spark, sf):
    """(item, text): the index before its postings are made, of which a search keeps the asked ones."""
    return read(spark, sf, "documents", F.md5(F.coalesce("text", F.lit(""))).alias("item"), "text")


def posting(spark, sf):
    return search.publish(indexed(spark, sf))


def asks(spark, sf):
    """The first three terms of every benchmark item, and of the documents whose id a hundred divides."""
    items = read(spark, sf, "benchmark", F.concat(F.lit("b"), "item_id").alias("query"), "text")
    docs = read(spark, sf, "documents", "doc_id", "text").where("doc_id % 100 = 0").select(F.concat(F.lit("d"), "doc_id").alias("query"), "text")
    return search.keyword_queries(items.unionByName(docs))


ANSWER = "answer AS (SELECT a.query, p.item FROM asks a JOIN posting p USING (term) GROUP BY a.query, p.item HAVING count(*) = (SELECT count(*) FROM asks b WHERE b.query = a.query))"
query("posting_index", recursive(POSTING, "SELECT term, count(*) AS items FROM posting GROUP BY term"))(lambda spark, sf: posting(spark, sf).groupBy("term").agg(F.count(F.lit(1)).alias("items")))
query("keyword_and", recursive(POSTING, ASK, ANSWER, "SELECT query, item FROM answer"))(lambda spark, sf: search.keyword_search(indexed(spark, sf), asks(spark, sf)))
query("keyword_arrays", recursive(POSTING, ASK, ANSWER, "SELECT query, item FROM answer"))(lambda spark, sf: search.search_by_arrays(indexed(spark, sf), asks(spark, sf)))
# Lists by site; of the first j of them the intersection travels on, if there is another site.
SITED = "dfs AS (SELECT term, count(*) AS df FROM posting GROUP BY term), sited AS (SELECT a.query, a.term, row_number() OVER (PARTITION BY a.query ORDER BY coalesce(df, 0), a.term) AS site, count(*) OVER (PARTITION BY a.query) AS sites FROM asks a LEFT JOIN dfs USING (term))"
SHIPPED = "runs AS (SELECT s.query, j, p.item FROM sited s JOIN (SELECT unnest([1, 2]) AS j) ON s.site <= j AND j < s.sites JOIN posting p USING (term) GROUP BY s.query, j, p.item HAVING count(*) = j), shipped AS (SELECT q.query, count(r.item) AS shipped FROM (SELECT DISTINCT query FROM asks) q LEFT JOIN runs r USING (query) GROUP BY q.query)"
query("index_shipped", recursive(POSTING, ASK, SITED, SHIPPED, "SELECT query, shipped FROM shipped"))(lambda spark, sf: search.shipped_postings(indexed(spark, sf), asks(spark, sf)))
COPIES = "counts AS (SELECT item, count(DISTINCT peer) AS copies FROM replica GROUP BY item)"
query("replica_histogram", recursive(graphs.FILES_SQL, COPIES, "SELECT copies, count(*) AS items FROM counts GROUP BY copies"))(lambda spark, sf: search.replica_histogram(graphs.peer_files(spark, sf)))
query("rare_items_copies", recursive(graphs.FILES_SQL, COPIES, "SELECT item, copies <= 1 AS rare FROM counts"))(lambda spark, sf: search.rare_items(graphs.peer_files(spark, sf), "copies", 1))
query("rare_items_term", recursive(graphs.FILES_SQL, POSTING, "dfs AS (SELECT term, count(*) AS df FROM posting GROUP BY term), low AS (SELECT item, min(df) <= 2 AS rare FROM posting JOIN dfs USING (term) GROUP BY item)", "SELECT DISTINCT item, coalesce(rare, false) AS rare FROM replica LEFT JOIN low USING (item)"))(
    lambda spark, sf: search.rare_items(graphs.peer_files(spark, sf), "term", 2, posting(spark, sf))
)
query(
    "rare_items_pair",
    recursive(
        graphs.FILES_SQL, POSTING, "dfs AS (SELECT term, count(*) AS df FROM posting GROUP BY term), sized AS (SELECT item, min(df) AS least, count(*) AS terms FROM posting JOIN dfs USING (term) GROUP BY item)",
        "open AS (SELECT item FROM sized WHERE terms > 1 AND least > 2), pairs AS (SELECT a.item, a.term AS t, b.term AS u FROM posting a JOIN posting b ON a.item = b.item AND a.term < b.term WHERE a.item IN (SELECT item FROM open))",
        "kinds AS (SELECT DISTINCT t, u FROM pairs), together AS (SELECT k.t, k.u, count(*) AS n FROM kinds k JOIN posting x ON x.term = k.t JOIN posting y ON y.term = k.u AND y.item = x.item GROUP BY k.t, k.u)",
        "low AS (SELECT item, terms > 1 AS rare FROM sized WHERE item NOT IN (SELECT item FROM open) UNION ALL SELECT item, min(n) <= 2 FROM pairs JOIN together USING (t, u) GROUP BY item)",
        "SELECT DISTINCT item, coalesce(rare, false) AS rare FROM replica LEFT JOIN low USING (item)",
    ),
)(lambda spark, sf: search.rare_items(graphs.peer_files(spark, sf), "pair", 2, indexed(spark, sf)))
query("rare_items_sample", recursive(graphs.FILES_SQL, f"seen AS (SELECT item, count(DISTINCT peer) AS copies FROM replica WHERE {scattered_sql('peer')} % 100 < 10 GROUP BY item)", "SELECT DISTINCT item, coalesce(copies, 0) <= 1 AS rare FROM replica LEFT JOIN seen USING (item)"))(lambda spark, sf: search.rare_items(graphs.peer_files(spark, sf), "sample", 1))
query("rare_items_random", recursive(graphs.FILES_SQL, f"SELECT DISTINCT item, {scattered_sql('item')} % 100 < 10 AS rare FROM replica"))(lambda spark, sf: search.rare_items(graphs.peer_files(spark, sf), "random", 0))
query("rare_items_results", recursive(graphs.FILES_SQL, POSTING, ASK, ANSWER, "sizes AS (SELECT query, count(*) AS n FROM answer GROUP BY query), low AS (SELECT item, min(n) <= 5 AS rare FROM answer JOIN sizes USING (query) GROUP BY item)", "SELECT DISTINCT item, coalesce(rare, false) AS rare FROM replica LEFT JOIN low USING (item)"))(
    lambda spark, sf: search.rare_items(graphs.peer_files(spark, sf), "results", 5, indexed(spark, sf), past_queries=asks(spark, sf))
)
query("hybrid_model", recursive(graphs.FILES_SQL, COPIES, "SELECT theta, round(sum(CASE WHEN copies <= theta THEN 1.0::DOUBLE ELSE 1 - pow(0.75::DOUBLE, copies) END) / count(*), 6) AS recall, CAST(coalesce(sum(copies) FILTER (copies <= theta), 0) AS BIGINT) AS published FROM counts, (SELECT CAST(unnest([0, 1, 2, 5]) AS BIGINT) AS theta) GROUP BY theta"))(
    lambda spark, sf: search.hybrid_model(search.replica_histogram(graphs.peer_files(spark, sf)), 20, 5, [0, 1, 2, 5])
)


def _hybrid(spark, sf):
    g = graphs.overlay(spark, sf).persist()
    rare = search.rare_items(graphs.peer_files(spark, sf), "copies", 1)
    return search.hybrid_search(g, 0, 2, peer_vertices(spark, sf, g), indexed(spark, sf), asks(spark, sf), rare)


query(
    "hybrid_search",
    recursive(
        O, VERTICES, WITHIN, graphs.FILES_SQL, PEERS, COPIES, POSTING, ASK, ANSWER,
        "near AS (SELECT DISTINCT item FROM within2 JOIN files USING (id) WHERE within2.src = 0)",
        "SELECT query, item, CASE WHEN n.item IS NOT NULL AND copies <= 1 THEN 'both' WHEN n.item IS NOT NULL THEN 'flood' ELSE 'index' END AS via FROM answer LEFT JOIN near n USING (item) LEFT JOIN counts USING (item) WHERE n.item IS NOT NULL OR copies <= 1",
    ),
)(_hybrid)
query("flood_vs_index_bytes", recursive(POSTING, ASK, SITED, SHIPPED, "SELECT 'index' AS design, round(avg(shipped) * 20, 6) AS bytes FROM shipped UNION ALL SELECT 'flood', CAST(1000 * 6 * 100 AS DOUBLE)"))(lambda spark, sf: search.feasibility(indexed(spark, sf), asks(spark, sf), 1000))


# Datalog: the same answers as the operators.
def engine(spark: SparkSession, sf: str) -> Engine:
    banned = exclusions(spark, sf).withColumnRenamed("excluded", "id")
    seeds = spark.createDataFrame([(3,), (7,)], "id bigint")
    return Engine(spark).register("edge", nation(spark, sf).select("src", "dst", "cost"), "src").register("seed", seeds).register("banned", banned)


def _named(found: DataFrame) -> DataFrame:
    return found.select(F.col("A").alias("src"), F.col("B").alias("dst"), *([F.col("C").alias("cost")] if "C" in found.columns else []))


_CHEAPEST = "#include routes #include cheapest ?- cheapest(A, B, C, P)."
_KEYED_SEEDS = recursive(N, keyed("@cost"), "SELECT src, dst, cost FROM best WHERE src IN (3, 7)")
query("datalog_reach", ORACLE_SQL["reach_pairs"])(lambda spark, sf: _named(engine(spark, sf).run("#include reach ?- linked(A, B).")))
query("datalog_best", recursive(N, keyed("@cost"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: _named(engine(spark, sf).run(_CHEAPEST)))
query("datalog_square", recursive(N, keyed("@cost"), "SELECT src, dst, cost FROM best"))(lambda spark, sf: _named(engine(spark, sf).run(_CHEAPEST, plan="square")))
query("datalog_left", _KEYED_SEEDS)(lambda spark, sf: _named(engine(spark, sf).run(_CHEAPEST, plan="left", seeds="seed")))
query("datalog_magic", _KEYED_SEEDS)(lambda spark, sf: _named(engine(spark, sf).run(_CHEAPEST, plan="right", seeds="seed")))
