"""Headline experiments and queries; one JSON line.

"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from netrecur.functions.metrics import Metric
from netrecur.operators import monitor, routes, workloads
from netrecur.catalog import QUERIES
from netrecur.sources import graphs

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
TIMED = ("reach_square_nation", "best_sum", "best_left", "best_delay", "dv_next_hop", "policy_best", "merged_short_wide", "live_links_asof", "horizon_stats", "posting_index", "keyword_and", "replica_histogram", "crawl_depth", "datalog_best")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    figures: dict[str, object] = {}

    def timed(name, run):
        start = time.perf_counter()
        out = run()
        seconds[name] = round(time.perf_counter() - start, 3)
        spark.catalog.clearCache()
        return out

    graph = workloads.overlay_connected(spark, SF_DIR)
    n = monitor.vertices_of(graph).count()

    def all_pairs():
        found, ledger = routes.routes(graph, Metric.hops(), vector=False)
        return found.count(), ledger

    pairs, right = timed("all_pairs_right", all_pairs)
    figures |= {"vertices": n, "pairs": pairs, "rounds": right.rounds, "right_per_vertex": round(right.total("shipped") / n, 1), "right_joined_per_vertex": round(right.total("joined") / n, 1), "right_kept_per_vertex": round(right.total("kept") / n, 1), "published_right_per_vertex": 1800}
    sweep, crossings = timed("askers_sweep", lambda: workloads.overhead_by_askers(graph, workloads.sweep_points(n), Metric.hops()))
    figures |= {"crossing_with_results": crossings["left_all"] and round(crossings["left_all"]), "crossing_without_results": crossings["left_none"] and round(crossings["left_none"]), "published_crossings": [600, 900]}
    figures["sweep"] = [[r["plan"], r["sources"], round(r["per_vertex"], 1)] for r in sweep.collect()]
    shared = timed("sharing_sweep", lambda: workloads.benefit_of_sharing(graph, [0.01, 0.5]).collect())
    figures["sharing"] = [[r["destinations"], r["mode"], round(r["per_vertex"], 1), round(r["hit_rate"], 3)] for r in shared]
    for name in TIMED:
        timed(name, lambda q=name: QUERIES[q](spark, SF_DIR).agg(F.count(F.lit(1))).first())
    print(json.dumps({"metric": "network queries, total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rsplit("sf", 1)[-1], "figures": figures}))
    spark.stop()


if __name__ == "__main__":
    main()
