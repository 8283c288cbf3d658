import datetime as dt

from pyspark.sql import functions as F

from netrecur.streaming.links import answered, last_reports, link_stream, live_links_stream, message_rate, stream_routes, with_owners

BASE = dt.datetime(2024, 1, 1)


def feed(spark, folder, rows):
    made = [(i, BASE + dt.timedelta(hours=h), s, kind, value, f'{{"k": {d}}}') for i, (h, s, d, kind, value) in enumerate(rows)]
    spark.createDataFrame(made, "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string").coalesce(1).write.mode("append").parquet(folder)


def test_lifetimes(spark, tmp_path):
    folder = str(tmp_path / "feed")
    feed(spark, folder, [(0, 1, 2, "view", 1.0), (0, 3, 4, "view", 1.0), (1, 3, 4, "error", 1.0)])
    feed(spark, folder, [(30, 5, 6, "view", 1.0)])
    feed(spark, folder, [(60, 7, 8, "view", 1.0)])
    out = live_links_stream(link_stream(spark, folder), dt.timedelta(hours=10)).writeStream.format("memory").queryName("lifetimes").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    out.awaitTermination(120)
    changes = {(r.src, r.dst, r.change) for r in spark.table("lifetimes").collect()}
    assert {(1, 2, "up"), (3, 4, "up"), (3, 4, "down"), (1, 2, "expired"), (5, 6, "up")} <= changes
    assert (3, 4, "expired") not in changes


def test_rates(spark, tmp_path):
    folder = str(tmp_path / "feed")
    feed(spark, folder, [(0, 1, 2, "view", 1.0), (0.5, 3, 4, "view", 1.0), (2, 3, 4, "error", 1.0)])
    out = message_rate(link_stream(spark, folder)).writeStream.format("memory").queryName("rates").outputMode("complete").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    out.awaitTermination(120)
    assert spark.table("rates").agg(F.sum("reports")).first()[0] == 3


def test_routes_follow_the_stream(spark, tmp_path):
    folder = str(tmp_path / "feed")
    feed(spark, folder, [(0, 1, 2, "view", 1.0), (1, 2, 3, "view", 1.0)])
    feed(spark, folder, [(2, 2, 3, "error", 1.0), (3, 1, 3, "view", 5.0)])
    seen = []
    stream_routes(link_stream(spark, folder), lambda state, n: seen.append({(r.src, r.dst): r.cost for r in state.collect()}), str(tmp_path / "c")).awaitTermination(120)
    assert seen[-1] == {(1, 2): 100, (1, 3): 500}


def test_a_restarted_stream_equals_an_unbroken_one(spark, tmp_path):
    """Reports of the first run are still known in the second, whose driver knows nothing of the first."""
    parts = [[(0, 1, 2, "view", 1.0), (1, 2, 3, "view", 1.0)], [(2, 2, 3, "error", 1.0), (3, 1, 3, "view", 5.0), (4, 4, 5, "view", None)], [(5, 3, 4, "view", 2.0)]]
    results = []
    for name, stops in (("whole", [3]), ("broken", [1, 2, 3, 3])):
        folder, at, seen = str(tmp_path / name), 0, []
        for stop in stops:
            while at < stop:
                feed(spark, folder, parts[at])
                at += 1
            stream_routes(link_stream(spark, folder), lambda state, n, out=seen: out.append({(r.src, r.dst): r.cost for r in state.collect()}), str(tmp_path / f"c-{name}")).awaitTermination(120)
        results.append(seen[-1])
        reports = last_reports(link_stream(spark, folder), str(tmp_path / f"r-{name}"))
        assert last_reports(link_stream(spark, folder), str(tmp_path / f"r-{name}")).count() == reports.count() == 5
    assert results[0] == results[1] and results[0][1, 4] == 700


def test_last_reports_of_nothing(spark, tmp_path):
    folder = str(tmp_path / "feed")
    feed(spark, folder, [])
    assert last_reports(link_stream(spark, folder), str(tmp_path / "c")).count() == 0


def test_a_report_without_a_value_keeps_the_cost(spark, tmp_path):
    folder = str(tmp_path / "feed")
    feed(spark, folder, [(0, 1, 2, "view", 1.0), (1, 1, 2, "view", None), (2, 3, 4, "view", None)])
    out = live_links_stream(link_stream(spark, folder), dt.timedelta(hours=10)).writeStream.format("memory").queryName("valueless").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    out.awaitTermination(120)
    assert {(r.src, r.dst, r.change, r.cost) for r in spark.table("valueless").collect()} == {(1, 2, "up", 100), (3, 4, "up", 0)}


def test_streams_join_tables_and_streams(spark, tmp_path):
    folder = str(tmp_path / "feed")
    feed(spark, folder, [(0, 1, 2, "error", 1.0), (0.5, 1, 2, "view", 1.0), (5, 1, 2, "view", 1.0)])
    owners = spark.createDataFrame([(1, "north")], "src bigint, owner string")
    for name, frame in (("owned", with_owners(link_stream(spark, folder), owners)), ("answers", answered(link_stream(spark, folder), link_stream(spark, folder)))):
        out = frame.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        out.awaitTermination(120)
    assert [r.owner for r in spark.table("owned").collect()] == ["north"] * 3 and spark.table("answers").count() == 1
