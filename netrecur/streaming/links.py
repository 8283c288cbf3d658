"""Link reports as a stream: lifetimes with event-time timers, rates, and routes per batch."""

from __future__ import annotations

import datetime as dt
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from netrecur.plans.storage import delete, versions

REPORT = "src bigint, dst bigint, cost bigint, up boolean, ts timestamp, event_id bigint"
FEED = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
CHANGE = "src bigint, dst bigint, change string, cost bigint, at timestamp"


def link_stream(spark: SparkSession, folder: str, lateness: str = "1 hour", files_per_batch: int = 1, files: str | None = None) -> DataFrame:
    """Reports (src, dst, cost, up, ts, event_id) from a folder of Parquet files (or those named ``files``), with a watermark.

    Watermarks need an instant, so the zoneless time is read as UTC.
    """
    reader = spark.readStream.schema(FEED).option("maxFilesPerTrigger", files_per_batch)
    events = (reader.option("pathGlobFilter", files) if files else reader).parquet(folder)
    moment = F.to_timestamp(F.concat(F.date_format("ts", "yyyy-MM-dd HH:mm:ss.SSSSSS"), F.lit("+00:00")))
    return events.select(
        F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("bigint").alias("dst"), F.round(F.col("value") * 100).cast("bigint").alias("cost"), (F.col("event_type") != "error").alias("up"), moment.alias("ts"), "event_id"
    ).where("src != dst").withWatermark("ts", lateness)


def _lifetime(ttl: dt.timedelta) -> Callable:
    def advance(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        src, dst = key
        cost, last, up = state.get if state.exists else (0, 0, False)
        changes = []
        if state.hasTimedOut:
            if up:
                changes.append((src, dst, "expired", cost, pd.Timestamp(last, unit="us", tz="UTC") + ttl))
            state.remove()
        else:
            rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
            for row in rows.itertuples():
                at = int(row.ts.timestamp() * 1_000_000)
                if at < last:
                    continue  # an older report than the one that holds
                if up and at > last + ttl.total_seconds() * 1e6:
                    changes.append((src, dst, "expired", cost, pd.Timestamp(last, unit="us", tz="UTC") + ttl))
                    up = False
                # A report without a value leaves the cost as it was.
                told = cost if pd.isna(row.cost) else int(row.cost)
                if row.up and not up:
                    changes.append((src, dst, "up", told, row.ts))
                elif row.up and told != cost:
                    changes.append((src, dst, "cost", told, row.ts))
                elif up and not row.up:
                    changes.append((src, dst, "down", told, row.ts))
                cost, last, up = told, at, bool(row.up)
            state.update((cost, last, up))
            expires = last // 1000 + int(ttl.total_seconds() * 1000)
            state.setTimeoutTimestamp(max(expires, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(changes, columns=["src", "dst", "change", "cost", "at"])

    return advance


def live_links_stream(reports: DataFrame, ttl: dt.timedelta) -> DataFrame:
    """Changes of links: up, cost, down, and expired when no report came for ``ttl`` of event time."""
    keyed = reports.groupBy("src", "dst")
    return keyed.applyInPandasWithState(_lifetime(ttl), CHANGE, "cost bigint, last bigint, up boolean", "append", GroupStateTimeout.EventTimeTimeout)


def message_rate(reports: DataFrame, window: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Reports per tumbling (or sliding) window and kind."""
    return reports.groupBy(F.window("ts", window, slide) if slide else F.window("ts", window), "up").agg(F.count(F.lit(1)).alias("reports"))


def user_sessions(reports: DataFrame, gap: str = "2 hours") -> DataFrame:
    """Sessions of a source: runs of reports with pauses shorter than ``gap``."""
    return reports.groupBy(F.session_window("ts", gap), "src").agg(F.count(F.lit(1)).alias("reports"))


def distinct_reports(reports: DataFrame) -> DataFrame:
    """Reports without repeated deliveries."""
    return reports.dropDuplicatesWithinWatermark(["event_id"])


def _folded(new: DataFrame, held: str | None, path: str) -> DataFrame:
    """The last report of every link, written to ``path``."""
    spark = new.sparkSession
    new = new.select("src", "dst", "cost", "up", "ts", "event_id")
    if held is not None:
        new = new.unionByName(spark.read.parquet(held))
    last = new.groupBy("src", "dst").agg(F.max_by(F.struct("cost", "up", "ts", "event_id"), F.struct("ts", "event_id")).alias("r")).select("src", "dst", "r.*")
    last.write.mode("overwrite").parquet(path)
    return spark.read.parquet(path)


def _stored(spark: SparkSession, checkpoint: str, below: int | None = None) -> str | None:
    """The newest complete table of last reports, or the newest before a batch: found on storage, so it outlives the driver."""
    known = [n for n in versions(spark, f"{checkpoint}/reports") if below is None or n < below]
    return f"{checkpoint}/reports/version={known[-1]}" if known else None


def _fold(batch: DataFrame, number: int, checkpoint: str) -> DataFrame:
    """The batch folded into what was stored before it; a batch that is run again writes the same version again."""
    spark = batch.sparkSession
    stored = _folded(batch, _stored(spark, checkpoint, number), f"{checkpoint}/reports/version={number}")
    for old in versions(spark, f"{checkpoint}/reports")[:-2]:
        delete(spark, f"{checkpoint}/reports/version={old}")
    return stored


def last_reports(reports: DataFrame, checkpoint: str) -> DataFrame:
    """Run a stream of reports to its present end and give the last report of every link, of earlier runs too."""
    spark = reports.sparkSession
    reports.writeStream.foreachBatch(lambda batch, number: _fold(batch, number, checkpoint) and None).option("checkpointLocation", f"{checkpoint}/offsets").trigger(availableNow=True).start().awaitTermination()
    path = _stored(spark, checkpoint)
    return spark.read.parquet(path) if path else spark.createDataFrame([], REPORT)


def stream_routes(reports: DataFrame, on_routes: Callable[[DataFrame, int], None], checkpoint: str, ttl: str = "3 DAYS"):
    """Long-running query: after every batch, bring best routes up to date and hand them over.

    The table of last reports is kept on storage under the number of its batch.  A query
    that starts again from the same checkpoint finds it there, so nothing reported
    before is lost; its routes are derived anew from the table, then kept up to date.
    """
    from netrecur.functions.metrics import Metric
    from netrecur.operators.dynamics import IncrementalRoutes

    held: dict = {"routes": None}

    def fold(batch: DataFrame, number: int) -> None:
        stored = _fold(batch, number, checkpoint)
        now = stored.agg(F.max("ts")).first()[0]
        links = stored.where(F.col("up") & (F.col("ts") + F.expr(f"INTERVAL {ttl}") > F.lit(now))).select("src", "dst", "cost")
        if held["routes"] is None:
            held["routes"] = IncrementalRoutes(links, Metric.sum())
        else:
            held["routes"].update(links)
        on_routes(held["routes"].state, number)

    return reports.writeStream.foreachBatch(fold).option("checkpointLocation", f"{checkpoint}/offsets").trigger(availableNow=True).start()


def with_owners(reports: DataFrame, owners: DataFrame) -> DataFrame:
    """Stream against table: each report with what is known of its source (src, ...)."""
    return reports.join(owners, "src", "left")


def answered(downs: DataFrame, ups: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream against stream: a link's down reports with the up reports that follow ``within`` that time: src, dst, down_at, up_at."""
    down = downs.where(~F.col("up")).select("src", "dst", F.col("ts").alias("down_at"))
    up = ups.where("up").select(F.col("src").alias("u_src"), F.col("dst").alias("u_dst"), F.col("ts").alias("up_at"))
    soon = (F.col("up_at") > F.col("down_at")) & (F.col("up_at") <= F.col("down_at") + F.expr(f"INTERVAL {within}"))
    return down.join(up, (F.col("src") == F.col("u_src")) & (F.col("dst") == F.col("u_dst")) & soon).select("src", "dst", "down_at", "up_at")
