"""Worked example, equivalence of plans, traps, and the shape of the round's plan."""

import heapq
import os

import pytest
from pyspark.sql import functions as F

from netrecur.functions.metrics import Metric, NotMonotone
from netrecur.operators import routes as R
from netrecur.operators.sharing import RouteCache
from netrecur.plans import fixpoint as engine_module
from netrecur.plans.fixpoint import Diverges, RecursivePlan, fixpoint, naive
from netrecur.plans.storage import release
from netrecur.sources.graphs import mirror, overlay, worked_example


@pytest.fixture(scope="module")
def skewed(spark):
    return worked_example(spark, "skewed").persist()


def pairs(found):
    return {(r.src, r.dst): (r.cost, tuple(r.path)) for r in found.collect()}


def dijkstra(links, start):
    best, heap = {}, [(0, start)]
    while heap:
        d, v = heapq.heappop(heap)
        if v in best:
            continue
        best[v] = d
        for w, c in links.get(v, ()):
            heapq.heappush(heap, (d + c, w))
    best.pop(start)
    return best


def test_rounds_of_the_worked_example(skewed):
    found, ledger = R.routes(skewed)
    assert [r[2:4] for r in ledger.rows] == [(6, 6), (6, 5), (3, 2), (1, 1), (0, 0)]
    assert pairs(found)[1, 6] == (3, (1, 2, 4, 6)) and pairs(found)[1, 7] == (4, (1, 2, 4, 6, 7))


def test_plans_agree(skewed):
    expected = pairs(R.routes(skewed)[0])
    for options in ({"recursion": "left"}, {"recursion": "square"}):
        assert pairs(R.routes(skewed, **options)[0]) == expected
    some = {k: v for k, v in expected.items() if k[0] in (2, 5)}
    assert pairs(R.routes(skewed, sources=[2, 5], restrict="source")[0]) == some
    assert pairs(R.routes(skewed, sources=[2, 5], recursion="left")[0]) == some
    assert pairs(R.routes(skewed, dests=[7], restrict="dest")[0]) == {k: v for k, v in expected.items() if k[1] == 7}


def test_counts_of_the_worked_example(spark, skewed):
    tie = worked_example(spark, "tie")
    assert R.closure(skewed)[0].count() == 14
    assert R.all_paths(skewed).count() == 18
    assert (R.distance_vector(skewed).count(), R.distance_vector(tie).count()) == (14, 16)
    assert R.distance_vector(tie, tie="canonical").count() == 14
    assert R.best_path(skewed, bound=3).count() == 10
    assert sorted(r.id for r in R.magic(skewed, R.id_frame(spark, [2, 5])).collect()) == [2, 4, 5, 6, 7]
    assert R.best_k_paths(skewed, 2, max_hops=6).count() == 18 == R.best_k_paths(skewed, 2, simple=False).count()
    with pytest.raises(ValueError):
        R.best_k_paths(skewed, 2)


def test_cycles_end_and_costs_are_least(spark):
    rows = [(1, 2, 4), (2, 1, 1), (2, 3, 5), (3, 1, 0), (1, 3, 20), (3, 3, 1), (1, 2, 3), (None, 1, 1)]
    g = spark.createDataFrame(rows, "src bigint, dst bigint, cost bigint")
    found = {(r.src, r.dst): r.cost for r in R.routes(g)[0].collect()}
    links = {1: [(2, 3), (3, 20)], 2: [(1, 1), (3, 5)], 3: [(1, 0)]}
    assert found == {(s, d): c for s in links for d, c in dijkstra(links, s).items()}


def test_overlay_against_dijkstra(spark, sf):
    g = overlay(spark, sf).persist()
    links = {}
    for r in g.collect():
        links.setdefault(r.src, []).append((r.dst, r.delay))
    start = min(links)
    found, _ = R.routes(g, Metric.sum("delay"), sources=[start], recursion="left", vector=False)
    assert {r.dst: r.cost for r in found.collect()} == dijkstra(links, start)


def test_messages_per_vertex_lie_in_the_expected_band(spark, sf):
    g = overlay(spark, sf).persist()
    _, ledger = R.routes(g, Metric.hops(), vector=False)
    assert 1.5 <= ledger.total("shipped") / 200 / 200 <= 2.2


def test_refusals(spark, skewed):
    with pytest.raises(NotMonotone):
        R.routes(skewed, Metric.average(), max_hops=3)
    with pytest.raises(ValueError):
        R.routes(spark.createDataFrame([(1, 2, -1)], "src bigint, dst bigint, cost bigint"))
    plan = RecursivePlan("up", R.id_frame(spark, [1]), lambda d, _: d.select((F.col("id") + 1).alias("id")), ["id"], "id")
    with pytest.raises(Diverges):
        fixpoint(plan, max_rounds=4)


def test_widest_path_and_empty_graph(spark):
    g = spark.createDataFrame([(1, 2, 9), (2, 3, 4), (1, 3, 2)], "src bigint, dst bigint, bandwidth bigint").withColumn("cost", F.lit(1))
    assert pairs(R.routes(g, Metric.bottleneck())[0])[1, 3] == (4, (1, 2, 3))
    assert R.routes(g.limit(0))[0].count() == 0
    assert R.closure(g.limit(0))[0].count() == 0


@pytest.mark.parametrize("options", [{}, {"recursion": "left"}, {"vector": False}, {"recursion": "left", "vector": False, "sources": [0, 3]}])
def test_hubs_are_spread_over_salts(spark, monkeypatch, options):
    """A star's centre holds most links: its facts go to several places, and nothing changes in the answer."""
    rows = [(0, i, i % 5 + 1) for i in range(1, 60)] + [(i, 0, i % 7 + 1) for i in range(1, 60)] + [(i, i + 1, 1) for i in range(1, 59)]
    g = spark.createDataFrame(rows, "src bigint, dst bigint, cost bigint").persist()
    plain = {tuple(r) for r in R.routes(g, **options)[0].select("src", "dst", "cost").collect()}
    monkeypatch.setattr(engine_module, "LEAST_HUB", 20)
    salts = engine_module.Salts(g.withColumnRenamed("dst", "e_dst"), "e_dst", 175, 8)
    assert list(salts.of) == [0] and salts.of[0] > 1
    salted, ledger = R.routes(g, **options)
    assert {tuple(r) for r in salted.select("src", "dst", "cost").collect()} == plain and "salt" not in salted.columns
    assert ledger.total("shipped") > 0


def test_known_routes_need_not_be_found_again(spark, skewed):
    whole, ledger = R.routes(skewed)
    cache = RouteCache(spark, skewed, Metric.sum())
    cache.put(R.routes(skewed, sources=[1], recursion="left")[0])
    assert {(r.src, r.dst): r.cost for r in cache.table.collect()}[2, 7] == 3
    again, less = R.routes(skewed, known=cache.table)
    assert pairs(again) == pairs(whole) and less.rounds < ledger.rounds


def test_central_ships_links_alone(skewed):
    found, ledger = R.routes(skewed, execution="central")
    assert pairs(found) == pairs(R.routes(skewed)[0]) and ledger.total("shipped", 1) == 6 and ledger.total("shipped") == 0


def test_auto_takes_the_cheaper_order(spark, sf):
    g = overlay(spark, sf).persist()
    few, ledger = R.routes(g, Metric.hops(), sources=[0, 1], recursion="auto", vector=False)
    assert ledger.plan == "left" and R.routes(g, Metric.hops(), recursion="auto", vector=False)[1].plan == "right"
    assert few.select("src").distinct().count() == 2


def test_rounds_leave_no_old_checkpoints(spark, monkeypatch):
    gone = []
    monkeypatch.setattr(engine_module, "release", lambda *frames: gone.extend(frames) or release(*frames))
    chain = spark.createDataFrame([(i, i + 1, 1) for i in range(10)], "src bigint, dst bigint, cost bigint")
    found, _ = R.routes(chain)
    assert found.count() == 55 and gone and all(not os.path.exists(f._jdf.queryExecution().logical().rdd().getCheckpointFile().get().removeprefix("file:")) for f in gone)


def test_squaring_needs_few_rounds(spark):
    chain = spark.createDataFrame([(i, i + 1, 1) for i in range(32)], "src bigint, dst bigint, cost bigint")
    found, square = R.routes(chain, Metric.hops(), recursion="square", vector=False)
    assert found.count() == 33 * 32 // 2 and square.rounds <= 7


def test_naive_gives_the_same(spark, skewed):
    links = skewed.select(F.col("src").alias("e_src"), F.col("dst").alias("e_dst"))
    plan = RecursivePlan("c", skewed.select("src", "dst"), lambda d, _: d.join(links, F.col("e_dst") == F.col("src")).select(F.col("e_src").alias("src"), "dst"), ["src", "dst"], "src")
    assert naive(plan).exceptAll(fixpoint(plan)[0]).count() == 0 and naive(plan).count() == 14


def test_mirror(spark, skewed):
    assert mirror(skewed).count() == 12


def test_a_round_has_one_exchange(spark, sf, monkeypatch):
    """The candidates' way to their holder is the only exchange, with links too many to broadcast."""
    import netrecur.plans.fixpoint as engine

    plans, keep = [], engine.settled

    def watched(frame):
        plans.append(frame._jdf.queryExecution().executedPlan().toString())
        return keep(frame)

    monkeypatch.setattr(engine, "settled", watched)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        R.routes(overlay(spark, sf).persist(), Metric.hops(), vector=False)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    rounds = plans[1:]
    assert len(rounds) >= 4 and all(p.count("Exchange hashpartitioning") == 1 for p in rounds), [p.count("Exchange hashpartitioning") for p in rounds]
    assert not any("Python" in p or "Arrow" in p for p in rounds)


def test_closure_of_groups_is_the_closure(spark, monkeypatch):
    monkeypatch.setattr(R, "GROUP_LINKS", 20)
    chain = lambda of, ids: [(a, b, of) for a, b in zip(ids, ids[1:], strict=False)]
    # Groups alone (a chain, a cycle, a fork, links given twice), groups that share vertices, one of them without a name, and a large one.
    links = chain(1, list(range(100, 115))) + chain(2, [200, 201, 202, 200]) + [(300, 301, 3), (300, 302, 3), (301, 303, 3), (302, 303, 3), (300, 301, 3)]
    links += chain(4, [400, 401, 402]) + chain(5, [402, 403, 404]) + chain(None, [404, 405, 406]) + chain(6, list(range(600, 650))) + [(700, None, 7), (700, 700, 7)]
    edges = spark.createDataFrame(links, "src bigint, dst bigint, of bigint")
    asked = []
    plain = R.closure
    monkeypatch.setattr(R, "closure", lambda e, **options: asked.append(e.count()) or plain(e, **options))
    found = sorted(map(tuple, R.closure_of_groups(edges, "of").collect()))
    assert found == sorted(map(tuple, plain(edges, recursion="square")[0].collect()))
    assert asked == [2 + 2 + 2 + 49]
    assert (400, 406) in found and (200, 200) in found and (600, 649) in found
