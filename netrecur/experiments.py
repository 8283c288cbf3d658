"""Registered queries of the experiments, their baselines and their measures."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from netrecur.functions.hashing import scattered_sql
from netrecur.functions.metrics import Metric
from netrecur.operators import monitor, routes, search, sharing, workloads
from netrecur.plans.chooser import choose_plan, graph_stats
from netrecur.queries import ANSWER, ASK, COPIES, LAYERS, N, O, PEERS, POSTING, REACH, SITED, VERTICES, WITHIN, asks, indexed, keyed, nation, peer_vertices, query, recursive
from netrecur.sources import graphs
from netrecur.sources.tables import read
from netrecur.variants import by_degree

HOPS = keyed("CAST(1 AS BIGINT)")

# Message overhead by askers, on the connected graph of all ids.  It is undirected, so
# what an asker's left recursion ships is what right recursion ships towards it.
POINTS = "[1, 2, 5, 10, 20, 30, 40, 50, 60, 70, 80, 90, 100]"
_SWEEP = f"""ids AS (SELECT DISTINCT src AS id FROM edge), size AS (SELECT count(*) AS n FROM ids),
ranked AS (SELECT id, row_number() OVER (ORDER BY id * 7919 % n, id) - 1 AS place FROM ids, size),
points AS (SELECT DISTINCT greatest(1, n * unnest({POINTS}) // 100) AS sources FROM size),
few AS (SELECT goal, count(*) AS shipped FROM layers GROUP BY goal), found AS (SELECT src, count(*) AS results FROM best GROUP BY src),
each AS (SELECT place, coalesce(shipped, 0) AS shipped, coalesce(results, 0) AS results FROM ranked LEFT JOIN few ON goal = id LEFT JOIN found ON src = id),
summed AS (SELECT sources, sum(shipped) AS few, sum(results) AS results FROM points JOIN each ON place < sources GROUP BY sources),
lines AS (SELECT 'right' AS plan, sources, (SELECT count(*) FROM layers) AS messages FROM summed UNION ALL SELECT 'left_none', sources, few FROM summed UNION ALL SELECT 'left_all', sources, few + results FROM summed)"""
query("fig3_sweep", recursive(graphs.CONNECTED_SQL, HOPS, LAYERS, _SWEEP, "SELECT plan, sources, CAST(messages AS BIGINT) AS messages, round(messages / n, 6) AS per_vertex FROM lines, size"))(
    lambda spark, sf: (lambda g: workloads.overhead_by_askers(g, workloads.sweep_points(monitor.vertices_of(g).count()))[0])(workloads.overlay_connected(spark, sf))
)


def _fig4() -> str:
    """One pair query per vertex: how far each walks, which vertices know a route by then, what is shipped."""
    return recursive(
        graphs.CONNECTED_SQL, HOPS,
        "ids AS (SELECT DISTINCT src AS id FROM edge), size AS (SELECT count(*) AS n FROM ids)",
        "runs AS (SELECT unnest([1, 50]) AS percent)",
        "pools AS (SELECT percent, greatest(1, CAST(ceil(percent * n / 100) AS BIGINT)) AS wide FROM runs, size)",
        "starts AS (SELECT id, row_number() OVER (ORDER BY id * 7919 % n, id) - 1 AS q FROM ids, size), goals AS (SELECT id, row_number() OVER (ORDER BY id * 6101 % n, id) - 1 AS slot FROM ids, size)",
        "asked AS (SELECT percent, q, s.id AS src, g.id AS dst FROM pools JOIN starts s ON true JOIN goals g ON g.slot = s.q * 104729 % wide WHERE s.id <> g.id)",
        "pairs AS (SELECT a.*, b.cost AS n FROM asked a JOIN best b ON b.src = a.src AND b.dst = a.dst)",
        # Routes of fewest links and least vector: the next vertex is the least one that is nearer.
        "ahead AS (SELECT e.src, b.dst AS goal, min(e.dst) AS next FROM best b JOIN edge e ON e.src = b.src LEFT JOIN best c ON c.src = e.dst AND c.dst = b.dst WHERE coalesce(c.cost, CASE WHEN e.dst = b.dst THEN 0 END) = b.cost - 1 GROUP BY e.src, b.dst)",
        "route AS (SELECT percent, q, dst AS goal, src AS spot, n AS rest FROM pairs UNION ALL SELECT r.percent, r.q, r.goal, a.next, r.rest - 1 FROM route r JOIN ahead a ON a.src = r.spot AND a.goal = r.goal WHERE r.rest > 1)",
        "known AS (SELECT percent, goal, spot, min(q) AS since, min(rest) AS rest FROM route GROUP BY percent, goal, spot)",
        "modes AS (SELECT unnest(['shared', 'alone']) AS mode)",
        """walk(percent, mode, q, spot, d) USING KEY (percent, mode, q, spot) AS (SELECT percent, mode, q, src, 0 FROM pairs, modes
  UNION SELECT w.percent, w.mode, w.q, e.dst, w.d + 1 FROM walk w JOIN pairs p ON p.percent = w.percent AND p.q = w.q JOIN edge e ON e.src = w.spot
  LEFT JOIN known k ON w.mode = 'shared' AND k.percent = w.percent AND k.goal = p.dst AND k.spot = w.spot AND k.since < w.q
  LEFT JOIN recurring.walk o ON o.percent = w.percent AND o.mode = w.mode AND o.q = w.q AND o.spot = e.dst
  WHERE k.spot IS NULL AND o.spot IS NULL AND w.spot <> p.dst AND w.d < p.n GROUP BY w.percent, w.mode, w.q, e.dst, w.d)""",
        "stops AS (SELECT w.*, k.rest, p.n FROM walk w JOIN pairs p ON p.percent = w.percent AND p.q = w.q JOIN known k ON k.percent = w.percent AND k.goal = p.dst AND k.spot = w.spot AND k.since < w.q WHERE w.mode = 'shared' AND w.d < p.n)",
        "helped AS (SELECT DISTINCT percent, q FROM stops WHERE d + rest = n)",
        """steps AS (SELECT w.percent, w.mode, w.q FROM walk w JOIN pairs p ON p.percent = w.percent AND p.q = w.q JOIN edge e ON e.src = w.spot JOIN walk v ON v.percent = w.percent AND v.mode = w.mode AND v.q = w.q AND v.spot = e.dst AND v.d = w.d + 1
  LEFT JOIN stops s ON s.percent = w.percent AND s.mode = w.mode AND s.q = w.q AND s.spot = w.spot LEFT JOIN helped h ON w.mode = 'shared' AND h.percent = w.percent AND h.q = w.q
  WHERE s.spot IS NULL AND w.spot <> p.dst AND (w.d < p.n - 1 OR w.d = p.n - 1 AND h.q IS NULL))""",
        "sent AS (SELECT percent, mode, count(*) AS m FROM steps GROUP BY percent, mode), met AS (SELECT percent, count(DISTINCT q) AS h FROM stops GROUP BY percent), whole AS (SELECT percent, count(*) AS queries FROM pairs GROUP BY percent)",
        """SELECT CAST(t.percent AS BIGINT) AS destinations, mode, queries, coalesce(m, 0) + queries AS messages, CASE WHEN mode = 'shared' THEN coalesce(h, 0) ELSE 0 END AS hits,
  round((coalesce(m, 0) + queries) / n, 6) AS per_vertex, round(CASE WHEN mode = 'shared' THEN coalesce(h, 0) ELSE 0 END / queries, 6) AS hit_rate FROM whole t JOIN modes ON true LEFT JOIN sent USING (percent, mode) LEFT JOIN met USING (percent), size""",
    )


query("fig4_share", _fig4())(lambda spark, sf: workloads.benefit_of_sharing(workloads.overlay_connected(spark, sf), [0.01, 0.5]))


def _overlay_sql(per: int = 3, most: int = 1000) -> str:
    return O.replace("least(1000, count(*))", f"least({most}, count(*))").replace(f"LIMIT (SELECT 3 *", f"LIMIT (SELECT {per} *")


def _named(sql: str, mark: str) -> str:
    """The parts of a graph and its counts under names of their own, for several graphs in one text."""
    for name in ("ends", "links", "edge", "best", "layers"):
        sql = sql.replace(f"{name} AS (", f"{name}{mark} AS (").replace(f"{name}(src", f"{name}{mark}(src").replace(f"FROM {name} ", f"FROM {name}{mark} ").replace(f"JOIN {name} ", f"JOIN {name}{mark} ").replace(f"recurring.{name} ", f"recurring.{name}{mark} ").replace(f"FROM {name})", f"FROM {name}{mark})").replace(f"FROM {name}\n", f"FROM {name}{mark}\n")
    return sql


def _sweep_sql(graphs_of: list[tuple[int, str]], first: str) -> str:
    parts, rows = [], []
    for i, (value, sql) in enumerate(graphs_of):
        parts.append(_named(", ".join([sql, HOPS, LAYERS]), str(i)))
        lead = f"CAST({value} AS BIGINT) AS {first}, " if first == "links" else ""
        rows.append(f"SELECT {lead}(SELECT count(DISTINCT src) FROM edge{i} ) AS vertices, (SELECT max(cost) FROM best{i} ) AS rounds, (SELECT count(*) FROM layers{i} ) AS messages, round((SELECT count(*) FROM layers{i} ) / (SELECT count(DISTINCT src) FROM edge{i} ), 6) AS per_vertex")
    return recursive(*parts, " UNION ALL ".join(rows))


query("density_sweep", _sweep_sql([(k, _overlay_sql(per=k)) for k in (2, 3, 6, 12)], "links"))(lambda spark, sf: workloads.density_sweep(spark, sf, [2, 3, 6, 12]))
query("size_sweep", _sweep_sql([(n, _overlay_sql(most=n)) for n in (100, 200, 400)], "size"))(lambda spark, sf: workloads.size_sweep(spark, sf, [100, 200, 400]))

# Plans side by side.
query(
    "dataflows_reach",
    recursive(
        N, REACH, keyed("@cost"), HOPS.replace("best", "hop"),
        "answers AS (SELECT 'reachable' AS query, (SELECT count(*) FROM reach) AS every, (SELECT count(*) FROM reach WHERE src IN (3, 12)) AS few UNION ALL SELECT 'shortest', (SELECT sum(cost) FROM best), (SELECT sum(cost) FROM best WHERE src IN (3, 12)) UNION ALL SELECT 'diameter', (SELECT max(cost) FROM hop), (SELECT max(cost) FROM hop WHERE src IN (3, 12)))",
        "SELECT p AS plan, query, CAST(CASE WHEN p = 'magic' THEN few ELSE every END AS BIGINT) AS answer FROM answers, (SELECT unnest(['right', 'left', 'square', 'magic']) AS p)",
    ),
)(lambda spark, sf: workloads.dataflows(nation(spark, sf), [3, 12]).select("plan", "query", "answer"))


def _rounds(spark, sf):
    """Rounds of closure by single links and by squaring, on long thin chains, and the pairs both find."""
    g = graphs.order_chain(spark, sf).persist()
    out = []
    for plan in ("right", "square"):
        found, ledger = routes.closure(g, recursion=plan)
        out.append((plan, ledger.rounds, found.count()))
    return spark.createDataFrame(out, "plan string, rounds bigint, pairs bigint")


query("rounds_linear_square", recursive(graphs.ORDER_SQL, HOPS, "longest AS (SELECT max(cost) AS n, count(*) AS pairs FROM best)", "SELECT 'right' AS plan, n AS rounds, pairs FROM longest UNION ALL SELECT 'square', CAST(ceil(log2(n)) AS BIGINT) + 1, pairs FROM longest"))(_rounds)
query("central_distributed", recursive(O, HOPS, LAYERS, "sizes AS (SELECT (SELECT count(*) FROM edge) AS e, (SELECT count(*) FROM best) AS p, (SELECT count(*) FROM layers) AS m, (SELECT max(n) FROM (SELECT count(*) AS n FROM best GROUP BY src)) AS h)", "SELECT 'central' AS execution, p AS pairs, e + p AS messages, e + p AS busiest FROM sizes UNION ALL SELECT 'distributed', p, e + m, h FROM sizes"))(lambda spark, sf: workloads.central_against_distributed(graphs.overlay(spark, sf)))


def _bytes(spark, sf):
    ledger = routes.routes(nation(spark, sf), Metric.hops())[1]
    return ledger.frame(spark).where("round > 1 and shipped > 0").select(F.col("round").cast("bigint").alias("round"), "shipped", "bytes")


query("ledger_bytes", recursive(N, HOPS, LAYERS, "SELECT round, count(*) AS shipped, CAST(sum(8 * (3 + round + 1)) AS BIGINT) AS bytes FROM layers GROUP BY round"))(_bytes)
query("ledger_left", recursive(O, HOPS, LAYERS, "SELECT round, count(*) AS shipped FROM layers GROUP BY round"))(
    lambda spark, sf: routes.routes(graphs.overlay(spark, sf), Metric.hops(), recursion="left", vector=False)[1].frame(spark).where("round > 1 and shipped > 0").select(F.col("round").cast("bigint").alias("round"), "shipped")
)


def _returned(spark, sf):
    """Messages of source routing, each result sent back as one more."""
    _, ledger = routes.source_routing(nation(spark, sf), Metric.hops())
    return spark.createDataFrame([(ledger.total("shipped"), ledger.results, ledger.messages)], "shipped bigint, results bigint, messages bigint")


query("source_routing_messages", recursive(N, HOPS, "steps AS (SELECT x.src, x.dst FROM best x JOIN edge e ON e.src = x.dst JOIN best y ON y.src = x.src AND y.dst = e.dst AND y.cost = x.cost + 1)", "SELECT (SELECT count(*) FROM steps) AS shipped, (SELECT count(*) FROM best) AS results, (SELECT count(*) FROM steps) + (SELECT count(*) FROM best) AS messages"))(_returned)


def _rolled(spark, sf):
    """Messages by the vertex that receives them, summed over nations, regions and all."""
    ledger = routes.routes(nation(spark, sf), Metric.hops(), vector=False, tally="src")[1]
    names = read(spark, sf, "nation", "n_nationkey", "n_name", "n_regionkey").join(read(spark, sf, "region", "r_regionkey", "r_name"), F.col("n_regionkey") == F.col("r_regionkey"))
    joined = ledger.tally.join(names, F.col("src") == F.col("n_nationkey"))
    return joined.rollup("r_name", "n_name").agg(F.sum("shipped").alias("messages")).select(F.coalesce("r_name", F.lit("all")).alias("region"), F.coalesce("n_name", F.lit("all")).alias("nation"), "messages")


query("messages_rollup", recursive(N, HOPS, LAYERS, "SELECT coalesce(r_name, 'all') AS region, coalesce(n_name, 'all') AS nation, count(*) AS messages FROM layers JOIN nation ON n_nationkey = origin JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)"))(_rolled)


def _retained(spark, sf):
    """What stays in the network when a query has run: facts and links, by plan."""
    g, out = nation(spark, sf), []
    for plan, options in (("right", {}), ("left of two", {"sources": [3, 12], "recursion": "left"}), ("towards two", {"dests": [9, 12], "restrict": "dest"})):
        found, ledger = routes.routes(g, Metric.hops(), vector=False, **options)
        out.append((plan, found.count(), ledger.links))
    return spark.createDataFrame(out, "plan string, facts bigint, links bigint")


query(
    "retained_state",
    recursive(
        N, HOPS, "near AS (SELECT unnest([9, 12]) AS id UNION SELECT src FROM best WHERE dst IN (9, 12))",
        "SELECT 'right' AS plan, (SELECT count(*) FROM best) AS facts, (SELECT count(*) FROM edge) AS links UNION ALL SELECT 'left of two', (SELECT count(*) FROM best WHERE src IN (3, 12)), (SELECT count(*) FROM edge) UNION ALL SELECT 'towards two', (SELECT count(*) FROM best WHERE dst IN (9, 12)), (SELECT count(*) FROM edge WHERE dst IN (SELECT id FROM near))",
    ),
)(_retained)


def _merged(spark, sf):
    """Facts explored for two metrics by two queries of their own and by one merged query."""
    g = nation(spark, sf)
    apart = [routes.routes(g, m, vector=False)[1] for m in (Metric.sum(), Metric.bottleneck())]
    both = sharing.merged_best_paths(g, [Metric.sum(), Metric.bottleneck()])[1]
    rows = [("separate", sum(x.total("joined") for x in apart), sum(x.total("shipped") for x in apart)), ("merged", both.total("joined"), both.total("shipped"))]
    return spark.createDataFrame(rows, "plan string, joined bigint, shipped bigint")


query("merged_against_separate")(_merged)


ASKERS = [1, 10, 100, 500, 700, 1000]


def _choices(spark, sf):
    """The plan that is chosen by number of askers, for the overlay and for the long thin graph of the orders, by their counts."""
    orders = read(spark, sf, "orders", "o_custkey").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))
    # A customer's orders are one chain, so the longest path has one link less than the most orders.
    longest = (orders.agg(F.max("n")).first()[0] or 1) - 1
    counted = (("overlay", graph_stats(graphs.overlay(spark, sf))), ("chain", replace(graph_stats(graphs.order_chain(spark, sf)), diameter=longest)))
    out = []
    for name, stats in counted:
        for askers in ASKERS:
            choice = choose_plan(stats, askers, rounds_matter=name == "chain")
            out.append((name, askers, choice.recursion))
    return spark.createDataFrame(out, "graph string, askers bigint, plan string")


query(
    "plan_choices",
    recursive(
        O, graphs.ORDER_SQL.replace("edge AS", "chain AS"),
        """stats AS (SELECT 'overlay' AS graph, (SELECT count(*) FROM (SELECT src FROM edge UNION SELECT dst FROM edge)) AS n, (SELECT count(*) FROM edge) AS e, 0 AS far
  UNION ALL SELECT 'chain', (SELECT count(*) FROM (SELECT src FROM chain UNION SELECT dst FROM chain)), (SELECT count(*) FROM chain), (SELECT max(k) - 1 FROM (SELECT count(*) AS k FROM orders GROUP BY o_custkey)))""",
        "rated AS (SELECT graph, CAST(n AS DOUBLE) AS n, e / n AS degree, 0.35::DOUBLE + 0.24::DOUBLE * (e / n) AS f, far FROM stats)",
        f"""SELECT graph, CAST(a AS BIGINT) AS askers, CASE WHEN graph = 'chain' AND far > 16 AND degree <= 2 THEN 'square'
  WHEN (f * 2.0::DOUBLE / 1.8::DOUBLE + 1) * a * n < f * n * n THEN 'left' ELSE 'right' END AS plan FROM rated, (SELECT unnest({ASKERS}) AS a)""",
    ),
)(_choices)

# Search: designs side by side.
PARTS = (O, VERTICES, WITHIN, graphs.FILES_SQL, PEERS, COPIES, POSTING, ASK, ANSWER)


def _files(spark, sf):
    g = graphs.overlay(spark, sf).persist()
    return g, peer_vertices(spark, sf, g)


def _wanted(spark, sf):
    return search.answered(indexed(spark, sf), asks(spark, sf))


query("flood_search", recursive(*PARTS, "SELECT w.item, min(h.hops) AS hop FROM (SELECT DISTINCT item FROM answer) w JOIN files f ON f.item = w.item JOIN within2 h ON h.src = 0 AND h.id = f.id GROUP BY w.item"))(
    lambda spark, sf: (lambda gf: monitor.flood_search(gf[0], 0, 2, gf[1], _wanted(spark, sf)))(_files(spark, sf))
)
query(
    "flood_against_degree",
    recursive(
        *PARTS, *by_degree(2, 3), "walked AS (" + " UNION ALL ".join(f"SELECT id FROM walked{h}" for h in range(4)) + "), deep AS (SELECT 0 AS id, 0 AS hop UNION SELECT e.dst, hop + 1 FROM deep d JOIN edge e ON e.src = d.id WHERE hop < 3), flooded AS (SELECT id, min(hop) AS hop FROM deep GROUP BY id)",
        "wanted AS (SELECT DISTINCT item FROM answer)",
        """SELECT 'flood' AS design, (SELECT count(*) FROM flooded f JOIN edge e ON e.src = f.id WHERE hop < 3) AS messages, (SELECT count(*) FROM flooded) AS reached, (SELECT count(DISTINCT item) FROM flooded JOIN files USING (id) JOIN wanted USING (item)) AS items,
  round((SELECT count(DISTINCT item) FROM flooded JOIN files USING (id) JOIN wanted USING (item)) / (SELECT count(*) FROM wanted), 6) AS recall
UNION ALL SELECT 'degree', (SELECT count(*) FROM sent1) + (SELECT count(*) FROM sent2) + (SELECT count(*) FROM sent3), (SELECT count(*) FROM walked), (SELECT count(DISTINCT item) FROM walked JOIN files USING (id) JOIN wanted USING (item)),
  round((SELECT count(DISTINCT item) FROM walked JOIN files USING (id) JOIN wanted USING (item)) / (SELECT count(*) FROM wanted), 6)""",
    ),
)(lambda spark, sf: (lambda gf: monitor.flood_against_degree(gf[0], 0, 3, 2, gf[1], _wanted(spark, sf)))(_files(spark, sf)))
query(
    "search_designs",
    recursive(
        *PARTS, "near AS (SELECT f.item, min(h.hops) AS hop FROM within2 h JOIN files f USING (id) WHERE h.src = 0 GROUP BY f.item)",
        """met AS (SELECT 'flood' AS design, query, item, hop FROM answer JOIN near USING (item) UNION ALL SELECT 'index of rare', query, item, 2 FROM answer JOIN counts USING (item) WHERE copies <= 1 UNION ALL SELECT 'full index', query, item, 2 FROM answer
  UNION ALL SELECT 'hybrid', query, item, hop FROM answer JOIN near USING (item) UNION ALL SELECT 'hybrid', query, item, 2 FROM answer JOIN counts USING (item) WHERE copies <= 1)""",
        "truth AS (SELECT query, count(DISTINCT item) AS items FROM answer GROUP BY query), each AS (SELECT design, query, count(DISTINCT item) AS found, min(hop) AS hop FROM met GROUP BY design, query)",
        "SELECT d AS design, count(*) AS queries, CAST(sum(coalesce(found, 0)) AS BIGINT) AS found, round(avg(coalesce(found, 0) / items), 6) AS recall, round(avg(hop), 6) AS latency FROM (SELECT unnest(['flood', 'index of rare', 'hybrid', 'full index']) AS d) JOIN truth ON true LEFT JOIN each ON each.design = d AND each.query = truth.query GROUP BY d",
    ),
)(lambda spark, sf: (lambda gf: search.recall_of_designs(gf[0], 0, 2, gf[1], indexed(spark, sf), asks(spark, sf), search.rare_items(graphs.peer_files(spark, sf), "copies", 1)))(_files(spark, sf)))
query(
    "partial_deployment",
    recursive(
        *PARTS, "near AS (SELECT DISTINCT item FROM within2 JOIN files USING (id) WHERE within2.src = 0)",
        f"holds AS (SELECT r.item, {scattered_sql('r.peer')} % 100 AS lot FROM replica r JOIN counts USING (item) WHERE copies <= 1), terms AS (SELECT item, count(*) AS n FROM posting GROUP BY item)",
        "lots AS (SELECT CAST(unnest([10, 25, 50, 75, 100]) AS BIGINT) AS percent)",
        """seen AS (SELECT percent, a.query, a.item, a.item IN (SELECT item FROM near) OR EXISTS (SELECT 1 FROM holds h WHERE h.item = a.item AND h.lot < percent) AS hit FROM answer a, lots),
  sent AS (SELECT percent, sum(n) AS published FROM lots JOIN holds ON lot < percent JOIN terms USING (item) GROUP BY percent)""",
        "SELECT percent, count(*) AS answers, count(*) FILTER (hit) AS found, round(count(*) FILTER (hit) / count(*), 6) AS recall, CAST(coalesce(any_value(published), 0) AS BIGINT) AS published FROM seen LEFT JOIN sent USING (percent) GROUP BY percent",
    ),
)(lambda spark, sf: (lambda gf: search.partial_deployment(graphs.peer_files(spark, sf), indexed(spark, sf), asks(spark, sf), monitor.flood(gf[0], 0, 2)[0].join(gf[1], "id"), 1, [10, 25, 50, 75, 100]))(_files(spark, sf)))
query("hybrid_model_exact", recursive(graphs.FILES_SQL, COPIES, "SELECT theta, round(sum(CASE WHEN copies <= theta THEN 1.0::DOUBLE ELSE 1 - list_reduce(list_transform(range(copies), lambda i: greatest(0.0::DOUBLE, (15.0::DOUBLE - i) / (20.0::DOUBLE - i))), lambda a, b: a * b) END) / count(*), 6) AS recall, CAST(coalesce(sum(copies) FILTER (copies <= theta), 0) AS BIGINT) AS published FROM counts, (SELECT CAST(unnest([0, 1, 2, 5]) AS BIGINT) AS theta) GROUP BY theta"))(
    lambda spark, sf: search.hybrid_model(search.replica_histogram(graphs.peer_files(spark, sf)), 20, 5, [0, 1, 2, 5], exact=True)
)
query("keyword_capped", recursive(POSTING, ASK, "short AS (SELECT term, item FROM posting QUALIFY row_number() OVER (PARTITION BY term ORDER BY item) <= 20)", "SELECT a.query, p.item FROM asks a JOIN short p USING (term) GROUP BY a.query, p.item HAVING count(*) = (SELECT count(*) FROM asks b WHERE b.query = a.query)"))(
    lambda spark, sf: search.keyword_search(indexed(spark, sf), asks(spark, sf), cap=20)
)
query(
    "keyword_recall",
    recursive(POSTING, ASK, ANSWER, "short AS (SELECT term, item FROM posting QUALIFY row_number() OVER (PARTITION BY term ORDER BY item) <= 20), got AS (SELECT a.query, p.item FROM asks a JOIN short p USING (term) GROUP BY a.query, p.item HAVING count(*) = (SELECT count(*) FROM asks b WHERE b.query = a.query))", "SELECT query, count(g.item) AS found, count(*) AS items, round(count(g.item) / count(*), 6) AS recall FROM answer LEFT JOIN got g USING (query, item) GROUP BY query"),
)(lambda spark, sf: search.capped_recall(indexed(spark, sf), asks(spark, sf), 20))


def _bloom() -> str:
    def places(alias: str) -> str:
        return "(" + ", ".join(scattered_sql(f"{alias}.item", i) for i in range(3)) + ")"

    parts = ["cand1 AS (SELECT s.query, s.sites, p.item FROM sited s JOIN posting p USING (term) WHERE s.site = 1)"]
    for j in (1, 2):
        parts.append(f"bits{j} AS (SELECT query, count(*) * 10 AS bits FROM cand{j} WHERE sites > {j} GROUP BY query)")
        marks = " UNION ".join(f"SELECT c.query, {scattered_sql('c.item', i)} % b.bits AS place FROM cand{j} c JOIN bits{j} b USING (query) WHERE c.sites > {j}" for i in range(3))
        parts.append(f"filter{j} AS ({marks})")
        tests = " AND ".join(f"EXISTS (SELECT 1 FROM filter{j} f WHERE f.query = s.query AND f.place = {scattered_sql('p.item', i)} % b.bits)" for i in range(3))
        parts.append(f"cand{j + 1} AS (SELECT s.query, s.sites, p.item FROM sited s JOIN posting p USING (term) JOIN bits{j} b USING (query) WHERE s.site = {j + 1} AND {tests})")
    last = " UNION ALL ".join(f"SELECT query, item FROM cand{j} WHERE sites = {j}" for j in (1, 2, 3))
    parts.append(f"last AS ({last}), cost AS (SELECT query, sum(bits) AS bits FROM (SELECT * FROM bits1 UNION ALL SELECT * FROM bits2) GROUP BY query)")
    return recursive(
        POSTING, ASK, ANSWER, SITED, *parts,
        "SELECT q.query, CAST(coalesce(any_value(c.bits), 0) AS BIGINT) AS bits, count(l.item) AS candidates, count(a.item) AS hits FROM (SELECT DISTINCT query FROM asks) q LEFT JOIN cost c USING (query) LEFT JOIN last l USING (query) LEFT JOIN answer a ON a.query = q.query AND a.item = l.item GROUP BY q.query",
    )


query("bloom_search", _bloom())(lambda spark, sf: search.bloom_search(indexed(spark, sf), asks(spark, sf)))
