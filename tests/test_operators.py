"""Policies, sharing, monitoring, overlay, dynamics, search and crawl on small inputs."""

from pyspark.sql import functions as F

from netrecur.catalog import QUERIES
from netrecur.functions.metrics import Metric
from netrecur.operators import crawl, dynamics, lists, monitor, overlay, policy, routes, search, sharing, workloads
from netrecur.plans.chooser import GraphStats, choose_plan
from netrecur.plans.ledger import crossover
from netrecur.sources import graphs


def rows(frame, *columns):
    return sorted(tuple(r[c] for c in columns) for r in frame.collect())


def test_exclusions(spark):
    g = graphs.worked_example(spark, "skewed").persist()
    banned = spark.createDataFrame([(2, 4), (1, 4), (1, 99)], "src bigint, excluded bigint")
    best = policy.best_permitted(g, banned, sources=[2], dests=[6])
    assert rows(best, "path", "cost") == [("2>5>6", 3)]
    listed = routes.all_paths(g)
    strict = policy.permitted_paths(listed, banned)
    literal = policy.permitted_paths(listed, banned, mode="per_pair")
    # Read literally, vertex 99 is off every path, so the source 1 gets all of its paths, and others none.
    assert strict.where("src = 1 and array_contains(path, 4)").count() == 0 and strict.where("src = 4").count() > 0
    assert literal.where("src = 1").count() == listed.where("src = 1").count() and literal.where("src = 4").count() == 0
    assert policy.permitted_paths(listed, banned, scope="transit").where("array_contains(path, 2) and path[size(path) - 1] = 4").count() == 0


def test_disjoint_paths(spark):
    g = graphs.worked_example(spark, "skewed").persist()
    assert rows(policy.disjoint_paths(g, 2, 6, 3), "rank", "path") == [(1, "2>4>6"), (2, "2>5>6")]
    direct = spark.createDataFrame([(1, 2, 1), (1, 3, 1), (3, 2, 1)], "src bigint, dst bigint, cost bigint")
    assert rows(policy.disjoint_paths(direct, 1, 2, 5), "path") == [("1>2",), ("1>3>2",)]


def test_sharing_never_costs_more_and_answers_alike(spark):
    g = graphs.worked_example(spark, "tie").persist()
    asked = spark.createDataFrame([(0, 1, 7), (1, 2, 7), (2, 4, 7)], "query_id bigint, src bigint, dst bigint")
    shared, cost = sharing.answer_pairs(g, asked, True, 1)
    alone, more = sharing.answer_pairs(g, asked, False, 1)
    assert rows(shared, "query_id", "cost") == rows(alone, "query_id", "cost") == [(0, 4), (1, 3), (2, 2)]
    assert cost.agg(F.sum("messages")).first()[0] < more.agg(F.sum("messages")).first()[0]
    assert cost.agg(F.sum("hits")).first()[0] == 2


def in_sequence(links, asked, share):
    """Pair queries one after another in plain Python: messages and hits."""
    known, messages, hits = {}, 0, 0
    for _, start, goal in sorted(asked):
        # The route of fewest links and least vector.
        paths = {start: (start,)}
        front = [start]
        while goal not in paths and front:
            found = {}
            for v in front:
                for w in links.get(v, ()):
                    if w not in paths:
                        found[w] = min(found.get(w, paths[v] + (w,)), paths[v] + (w,))
            paths |= found
            front = list(found)
        if goal not in paths:
            continue
        route, n = paths[goal], len(paths[goal]) - 1
        seen, front, depth, helped, hit = {start}, [start], 0, False, False
        while front and depth < n:
            stops = [v for v in front if share and (v, goal) in known]
            hit |= bool(stops)
            helped |= any(known[v, goal] + depth == n for v in stops)
            front = [v for v in front if v not in stops]
            if helped and depth == n - 1:
                break
            sent = [w for v in front for w in links.get(v, ()) if w not in seen]
            messages += len(sent)
            seen |= set(sent)
            front = [w for w in sorted(set(sent)) if w != goal]
            depth += 1
        messages, hits = messages + 1, hits + hit
        for i, v in enumerate(route[:-1]):
            known[v, goal] = n - i
    return messages, hits


def test_sequential_costs_are_those_of_a_sequence(spark, sf):
    """All queries in one loop count what the queries cost one after another; sharing pays more for few destinations."""
    g = workloads.overlay_connected(spark, sf)
    links = {}
    for r in g.collect():
        links.setdefault(r.src, set()).add(r.dst)
    rates = []
    for percent in (0.01, 0.1, 0.5):
        asked = [tuple(r) for r in workloads.pair_queries(g, percent).select("query_id", "src", "dst").collect()]
        frame = spark.createDataFrame(asked, "query_id bigint, src bigint, dst bigint")
        runs = frame.withColumn("run", F.lit(0)).withColumn("share", F.lit(False)).unionByName(frame.withColumn("run", F.lit(1)).withColumn("share", F.lit(True)))
        got = {r.run: (r.messages, r.hits) for r in sharing.sequential_costs(g, runs).collect()}
        assert got == {0: in_sequence(links, asked, False), 1: in_sequence(links, asked, True)}
        assert got[1][0] <= got[0][0]
        rates.append(got[1][1] / len(asked))
    assert rates[0] > 0.9 > rates[2] and rates == sorted(rates, reverse=True)


def test_overlay_is_connected(spark, sf):
    g = workloads.overlay_connected(spark, sf)
    found = monitor.components(g)
    assert found.count() == 200 and found.select("component").distinct().count() == 1


def test_share_ratio_is_counted(spark):
    g = graphs.worked_example(spark, "skewed")
    found = routes.routes(g)[0].persist()
    one, two = (sharing.share_ratio(found, ids).first() for ids in ([2], [1, 2]))
    # Vertex 2's routes rest on its own and those of 4, 5 and 6; vertex 1's on all of these and its own five.
    assert one.shared == 0 and one.ratio == 0.0 and two.shared == one.used and two.used == one.used + 5


def test_merged_equals_separate(spark):
    g = graphs.worked_example(spark, "skewed").withColumn("bandwidth", F.col("src") * 7 % 5 + 1).persist()
    merged, _ = sharing.merged_best_paths(g, [Metric.sum(), Metric.bottleneck()])
    short = routes.routes(g, Metric.sum(), vector=False)[0]
    wide = routes.routes(g, Metric.bottleneck(), vector=False)[0]
    assert rows(merged.where("metric = 'sum(cost)'"), "src", "dst", "cost") == rows(short, "src", "dst", "cost")
    assert rows(merged.where("metric != 'sum(cost)'"), "src", "dst", "cost") == rows(wide, "src", "dst", "cost")


def test_monitoring(spark):
    g = graphs.worked_example(spark, "tie").persist()
    assert rows(monitor.horizon(g, 2, [2]), "id", "hops") == [(2, 0), (4, 1), (5, 1), (6, 2)]
    assert monitor.diameter(g).first()[0] == 4
    assert [monitor.path_count(g, 2, 6, 5, k).first()[0] for k in ("simple", "walk", "shortest")] == [2, 2, 2]
    reached, ledger = monitor.flood(g, 1, 3)
    assert rows(reached, "id", "hop") == [(1, 0), (2, 1), (4, 2), (5, 2), (6, 3)] and ledger.total("shipped", 1) == 5
    files = spark.createDataFrame([(4, "x"), (6, "x"), (6, "y")], "id bigint, item string")
    stats = monitor.horizon_stats(monitor.horizon(g, 2, [2]), files).first()
    assert (stats.peers, stats.files, stats.free_loaders, stats.avg_files) == (4, 3, 2, 0.75)
    assert rows(monitor.popular_files(monitor.horizon(g, 2, [2]), files, 1), "item", "peers") == [("x", 2)]
    live = monitor.resilience(g, spark.createDataFrame([(4,)], "id bigint"), spark.createDataFrame([(2, 6), (1, 4)], "src bigint, dst bigint"), 4)
    assert rows(live, "src", "dst", "live_paths") == [(2, 6, 1)]
    assert rows(sharing.reach_count(g), "id", "reach") == [(1, 5), (2, 4), (4, 2), (5, 2), (6, 1)]


def test_ring(spark, sf):
    ring = graphs.ring(spark, sf).persist()
    places = sorted((r.position, r.id) for r in ring.collect())
    keys = spark.createDataFrame([(k,) for k in (0, 1, 40000, 65535, 30000)], "key bigint")
    expected = sorted((k, next((i for p, i in places if p >= k), places[0][1])) for (k,) in keys.collect())
    assert rows(overlay.owner_of(keys, ring), "key", "owner") == expected
    asked = ring.select(F.col("id").alias("start"), (F.col("id") * 48271 % 65536).cast("bigint").alias("key"))
    found = overlay.ring_lookup(ring, overlay.fingers(ring), asked)
    assert found.count() == ring.count() and found.agg(F.max("hops")).first()[0] <= 5


def test_incremental_equals_full(spark):
    kept = dynamics.IncrementalRoutes(graphs.worked_example(spark, "skewed"))

    def same():
        full = kept.recompute()
        return kept.state.exceptAll(full).count() == 0 and full.exceptAll(kept.state).count() == 0

    kept.apply_inserts(spark.createDataFrame([(1, 6, 1), (7, 1, 2)], "src bigint, dst bigint, cost bigint"))
    assert same()
    kept.remove(spark.createDataFrame([(1, 6)], "src bigint, dst bigint"))
    assert same()
    kept.update(graphs.worked_example(spark, "tie"))
    assert same() and kept.state.count() == 14


def test_soft_state(spark, sf):
    feed = graphs.event_feed(spark, sf)
    live = dynamics.live_links(feed, "2024-01-20", "5 DAYS").persist()
    assert live.count() > 0 and live.where("expires_at <= timestamp_ntz'2024-01-20'").count() == 0
    stamped = dynamics.stamped_best(live)
    bad = stamped.where("expires_at < oldest_at")
    assert stamped.count() >= live.count() and bad.count() == 0


def test_search(spark):
    docs = spark.createDataFrame([("a", "red fish blue"), ("b", "red blue"), ("c", "Fish!"), ("d", None)], "item string, text string")
    posting = search.publish(docs)
    asked = spark.createDataFrame([(1, "red"), (1, "blue"), (2, "fish"), (3, "none")], "query bigint, term string")
    expected = [(1, "a"), (1, "b"), (2, "a"), (2, "c")]
    assert rows(search.keyword_search(posting, asked), "query", "item") == expected == rows(search.search_by_arrays(posting, asked), "query", "item")
    truth = search.keyword_search(posting, asked)
    assert rows(search.recall(search.keyword_search(posting, asked, cap=1), truth), "query", "recall") == [(1, 0.5), (2, 0.5)]
    model = search.hybrid_model(spark.createDataFrame([(1, 8), (4, 2)], "copies bigint, items bigint"), 20, 5, [0, 1, 4])
    recalls = [r for _, r in rows(model, "theta", "recall")]
    assert recalls == sorted(recalls) and recalls[-1] == 1.0


def test_rare_pairs_are_all_pairs(spark):
    # In some items b lies between a and c in alphabetical order, in others nothing does.
    texts = {"x": "a b c", "y": "a c", "z": "a c d", "u": "b c d", "v": "b a d", "w": "a", "t": "b d a c"}
    posting = spark.createDataFrame([(t, i) for i, text in texts.items() for t in text.split()], "term string, item string")
    held = spark.createDataFrame([("p", i) for i in texts], "peer string, item string")
    words = {i: set(text.split()) for i, text in texts.items()}
    for theta in (1, 2, 3):
        truth = [(i, any(sum({a, b} <= o for o in words.values()) <= theta for a in w for b in w if a < b)) for i, w in sorted(words.items())]
        assert rows(search.rare_items(held, "pair", theta, posting), "item", "rare") == truth


def test_rare_pairs_of_near_copies_are_not_formed(spark, monkeypatch):
    # Near copies of a long item, and short items of common terms: their pairs are in many items, but for the few planted ones.
    import random

    from netrecur.operators import pairs

    draw = random.Random(5)
    names = [chr(97 + i // 26) + chr(97 + i % 26) for i in range(300)]
    copies = [" ".join(w for w in names if draw.random() < 0.99) for _ in range(30)]
    short = [" ".join(draw.sample(names[:12], draw.randint(1, 5))) for _ in range(60)]
    planted = ["za zb", "za zc", "zb zc", "za zc aa", "zb zc aa", "za aa ab", "zb ab", "zc ab", "zd ze", "zd ze", "zd ze zf", "", "zg"]
    texts = dict(enumerate(copies + short + planted))
    indexed = spark.createDataFrame(list(texts.items()), "item bigint, text string")
    held = indexed.select(F.lit("p").alias("peer"), "item")
    words = {i: set(text.split()) for i, text in texts.items()}
    counts = {}
    for w in words.values():
        for a in w:
            for b in w:
                counts[a, b] = counts.get((a, b), 0) + (a < b)
    asked = []
    plain = pairs.together
    monkeypatch.setattr(pairs, "together", lambda items, terms, one, other, theta: asked.append(len(one)) or plain(items, terms, one, other, theta))
    for theta, ids, some in ((2, 2_000_000, 2_000_000), (20, 1500, 1500), (300, 2_000_000, 2_000_000)):
        monkeypatch.setattr(pairs, "BLOCK_IDS", ids)
        monkeypatch.setattr(pairs, "BLOCK_PAIRS", some)
        truth = [(i, any(counts[a, b] <= theta for a in w for b in w if a < b)) for i, w in sorted(words.items())]
        assert rows(search.rare_items(held, "pair", theta, indexed), "item", "rare") == truth
        if theta == 2:
            # All pairs of the near copies would be 1.3 million.
            assert sum(asked) < 50_000


def test_crawl_limits_delay_but_lose_nothing(spark):
    pages = spark.createDataFrame([(1, "a"), (2, "a"), (3, "a"), (4, "b")], "page_id bigint, host string")
    links = spark.createDataFrame([(1, 2), (1, 3), (3, 4)], "src bigint, dst bigint")
    seeds = spark.createDataFrame([(1,)], "page_id bigint")
    assert rows(crawl.crawl(links, pages, seeds), "page_id", "depth") == [(1, 0), (2, 1), (3, 1), (4, 2)]
    assert rows(crawl.crawl(links, pages, seeds, per_host_limit=1), "page_id", "depth") == [(1, 0), (2, 1), (3, 2), (4, 3)]


def test_crawl_follows_anchors_of_many_pages(spark, tmp_path):
    html = [(i, f"http://{'a' if i < 12 else 'b'}.org/{i}", f'<a href="/all"><a href="/{i}">') for i in range(20)]
    spark.createDataFrame(html, "page_id bigint, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    limited = {r.page_id: r.depth for r in QUERIES["crawl_rate_limited"](spark, str(tmp_path)).collect()}
    # Both seeds first, then two pages of a host in each round.
    assert limited == {i: (i - (0 if i < 12 else 12) + 1) // 2 for i in range(20)}
    assert sorted(r.depth for r in QUERIES["crawl_depth"](spark, str(tmp_path)).collect()) == [0] * 2 + [1] * 18
    assert sum(r.pages for r in QUERIES["crawl_partition_load"](spark, str(tmp_path)).collect()) == 20


def test_chooser_crosses_where_it_should():
    stats = GraphStats(1000, 6000, right_factor=1.8)
    assert choose_plan(stats, 500, 1000).recursion == "left" and choose_plan(stats, 700, 1000).recursion == "right"
    assert choose_plan(stats, 850, 0).recursion == "left" and choose_plan(stats, 950, 0).recursion == "right"
    assert crossover([(0, 0.0), (10, 20.0)], 15.0) == 7.5


def test_merging_by_correlation():
    stats = GraphStats(1000, 6000)
    assert choose_plan(stats, 1000, correlation=0.8).merge and not choose_plan(stats, 1000, correlation=0.1).merge
    # Denser graphs ship more for each asker, so fewer askers make the shared exploration pay.
    assert choose_plan(GraphStats(1000, 24000), 750).recursion == "left" and choose_plan(stats, 750).recursion == "right"


def test_bloom_search_finds_all_hits(spark):
    docs = spark.createDataFrame([(str(i), " ".join(w for w, m in (("a", 2), ("b", 3), ("c", 5)) if i % m == 0)) for i in range(300)], "item string, text string")
    posting = search.publish(docs)
    asked = spark.createDataFrame([(1, "a"), (1, "b"), (1, "c"), (2, "c"), (3, "none"), (3, "a")], "query bigint, term string")
    got = {r["query"]: r for r in search.bloom_search(posting, asked).collect()}
    assert got[1].hits == 10 and got[1].candidates >= 10 and got[2].hits == 60 == got[2].candidates and got[2].bits == 0 and got[3].hits == 0
    shipped = dict(rows(search.shipped_postings(posting, asked), "query", "shipped"))
    # c (60) travels to b, c and b (20) to a; a single list and an empty first one travel nowhere.
    assert shipped == {1: 80, 2: 0, 3: 0}


def test_arrays_in_slices_give_the_same(spark, monkeypatch):
    docs = spark.createDataFrame([(str(i), " ".join(w for w, m in (("a", 2), ("b", 3)) if i % m == 0)) for i in range(100)], "item string, text string")
    posting = search.publish(docs)
    asked = spark.createDataFrame([(1, "a"), (1, "b"), (2, "a"), (3, "a"), (3, "none")], "query bigint, term string")
    monkeypatch.setattr(search, "LIST_ITEMS", 7)
    assert rows(search.search_by_arrays(posting, asked), "query", "item") == rows(search.keyword_search(posting, asked), "query", "item")


def test_merged_exploration_ships_less_than_two(spark, sf):
    found = {r.plan: r for r in QUERIES["merged_against_separate"](spark, sf).collect()}
    assert found["merged"].shipped <= found["separate"].shipped and found["merged"].joined <= found["separate"].joined


def test_rate_limited_crawl_against_brute_force(spark, sf):
    """Two pages of a host a round, least page first, over the anchors that pages share."""
    links = [tuple(r) for r in graphs.page_links(spark, sf).select("page_id", "host", "anchor").collect()]
    host = {p: h for p, h, _ in links}
    anchors, pages = {}, {}
    for p, _, a in links:
        anchors.setdefault(p, set()).add(a)
        pages.setdefault(a, set()).add(p)
    waiting = {min(p for p in host if host[p] == h) for h in set(host.values())}
    depth, number = {}, 0
    while waiting:
        taken = set()
        for h in set(host.values()):
            taken |= set(sorted(p for p in waiting if host[p] == h)[:2])
        depth |= dict.fromkeys(taken, number)
        waiting = (waiting | {q for p in taken for a in anchors[p] for q in pages[a]}) - set(depth)
        number += 1
    assert {r.page_id: r.depth for r in QUERIES["crawl_rate_limited"](spark, sf).collect()} == depth


def test_lists_dealt_by_item(spark, monkeypatch):
    """Answers, counts, shipped items and cut lists against brute force, over blocks of queries and small batches, from texts and from postings."""
    texts = {f"i{i:03}": " ".join(w for w, m in (("a", 2), ("b", 3), ("c", 5), ("d", 7)) if i % m == 0) + ("" if i % 2 else "  A, é!") for i in range(120)}
    docs = spark.createDataFrame([*texts.items(), *list(texts.items())[:40]], "item string, text string")
    wants = {"q1": ["a", "b"], "q2": ["c", "a", "d"], "q3": ["d"], "q4": ["none", "a"], "q5": ["b", "c"]}
    asked = spark.createDataFrame([(q, t) for q, ts in wants.items() for t in ts], "query string, term string")
    words = {i: {w for w in "".join(c if "a" <= c <= "z" else " " for c in text.lower()).split()} for i, text in texts.items()}
    truth = {q: {i for i, w in words.items() if set(ts) <= w} for q, ts in wants.items()}
    monkeypatch.setattr(lists, "BLOCK_QUERIES", 2)
    monkeypatch.setattr(lists, "BATCH_ITEMS", 13)
    pairs = sorted((q, i) for q, items in truth.items() for i in items)
    sizes = {t: sum(t in w for w in words.values()) for t in "abcd"}
    travels = {}
    for q, ts in wants.items():
        order = sorted(ts, key=lambda t: (sizes.get(t, 0), t))
        travels[q] = sum(sum(set(order[:j]) <= w for w in words.values()) for j in range(1, len(order)))
    for index in (docs, search.publish(docs)):
        assert rows(search.keyword_search(index, asked), "query", "item") == pairs == rows(search.search_by_arrays(index, asked), "query", "item")
        assert dict(rows(search.shipped_postings(index, asked), "query", "shipped")) == travels
        assert dict(rows(search.answered(index, asked), "item", "n")) == {i: n for i in texts if (n := sum(i in items for items in truth.values()))}
        assert dict(rows(search.least_answers(index, asked), "item", "least")) == {i: min(len(t) for t in truth.values() if i in t) for i in texts if any(i in t for t in truth.values())}
        short = {t: set(sorted(i for i, w in words.items() if t in w)[:9]) for t in "abcd"}
        cut = {q: set.intersection(*(short.get(t, set()) for t in ts)) for q, ts in wants.items()}
        assert rows(search.keyword_search(index, asked, cap=9), "query", "item") == sorted((q, i) for q, items in cut.items() for i in items)
        assert rows(search.capped_recall(index, asked, 9), "query", "found", "items") == sorted((q, len(cut[q]), len(t)) for q, t in truth.items() if t)
    # No list is joined with the queries, so no row per query and listed item is ever shuffled.
    plan = search.keyword_search(docs, asked)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Generate" not in plan


def test_plan_choices_follow_the_tables(spark, sf, tmp_path):
    """One customer with twenty orders makes the chain long, and squaring is chosen; twelve orders do not."""
    import os

    chosen = {}
    for n in (12, 20):
        at = tmp_path / str(n)
        at.mkdir()
        for name in ("part", "lineitem"):
            os.symlink(f"{sf}/{name}.parquet", at / f"{name}.parquet")
        spark.read.parquet(f"{sf}/orders.parquet").limit(n).withColumn("o_custkey", F.lit(1).cast("bigint")).write.parquet(f"{at}/orders.parquet")
        chosen[n] = {r.plan for r in QUERIES["plan_choices"](spark, str(at)).where("graph = 'chain'").collect()}
    assert chosen[20] == {"square"} and "square" not in chosen[12]


def test_bloom_filters_are_shared_and_dealt_in_blocks(spark, monkeypatch):
    """The same bits, candidates and hits however few filters are built at once; no row per query, item and probe."""
    docs = spark.createDataFrame([(str(i), " ".join(w for w, m in (("a", 2), ("b", 3), ("c", 5), ("d", 7)) if i % m == 0)) for i in range(400)], "item string, text string")
    asked = spark.createDataFrame([(q, t) for q, ts in enumerate(("abc", "abcd", "d", "cd", "bd", "abc")) for t in ts], "query bigint, term string")
    whole = rows(search.bloom_search(docs, asked), "query", "bits", "candidates", "hits")
    monkeypatch.setattr(lists, "FILTER_BITS", 100)
    assert rows(search.bloom_search(docs, asked), "query", "bits", "candidates", "hits") == whole and whole[0][1:] == whole[5][1:]
    assert [r[3] for r in whole] == [sum(all(i % m == 0 for m in ms) for i in range(400)) for ms in ((2, 3, 5), (2, 3, 5, 7), (7,), (5, 7), (3, 7), (2, 3, 5))]
