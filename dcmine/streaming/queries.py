"""Registered streaming queries over the events, each run until what is there has been read."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from dcmine.functions.model import Group, PredicateSpace
from dcmine.plans.discover import constraints_frame
from dcmine.sources.shared import fresh_path
from dcmine.sources.tables import load
from dcmine.streaming.monitor import DiscoveryMonitor, drained, events_by_day, first_value_conflicts, stream_events

Query = Callable[[SparkSession, str], DataFrame]


def stream_tumbling_counts(s: SparkSession, d: str) -> DataFrame:
    """Hourly counts that the watermark has closed."""
    w = stream_events(s, d).withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 hour")).count()
    return drained(w.select(F.col("window.start").alias("start"), F.col("count").alias("n")))


def stream_sliding_counts(s: SparkSession, d: str) -> DataFrame:
    w = stream_events(s, d).withWatermark("ts", "2 hours").groupBy(F.window("ts", "2 hours", "1 hour"), "event_type").count()
    return drained(w.select(F.col("window.start").alias("start"), "event_type", F.col("count").alias("n")))


def stream_sessions(s: SparkSession, d: str) -> DataFrame:
    w = stream_events(s, d).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "30 minutes"), "user_id").count()
    return drained(w.select("user_id", F.col("session_window.start").alias("start"), F.col("count").alias("n")))


def stream_totals_complete(s: SparkSession, d: str) -> DataFrame:
    """Running totals, the whole result given out anew at each trigger; the last one counts."""
    out = drained(stream_events(s, d).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")), "complete")
    last = F.max("batch").over(Window.partitionBy(F.lit(1)))
    return out.withColumn("last", last).where("batch = last").select("event_type", "n", "total")


def stream_totals_update(s: SparkSession, d: str) -> DataFrame:
    """Totals by user, only changed ones given out at a trigger; the last one of each user counts."""
    out = drained(stream_events(s, d).groupBy("user_id").agg(F.count(F.lit(1)).alias("n")), "update")
    return out.groupBy("user_id").agg(F.max_by("n", "batch").alias("n"))


def stream_late_rows(s: SparkSession, d: str) -> DataFrame:
    """Rows of the first fifth of the days, sent again after all others: their windows are closed, so that no count changes; how many
    rows the watermark drops is what the totals lack."""
    path, schema = events_by_day(s, d)
    events = load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    ends = events.agg(F.min("ts").alias("low"), F.max("ts").alias("high")).first()
    late = events.where(F.col("ts") < F.lit(ends["low"] + (ends["high"] - ends["low"]) / 5))
    late.coalesce(1).write.mode("append").parquet(path)
    stream = s.readStream.schema(schema).option("maxFilesPerTrigger", 2).parquet(path).withWatermark("ts", "2 hours")
    counted = drained(stream.groupBy(F.window("ts", "1 hour")).count().select(F.col("window.start").alias("start"), F.col("count").alias("n")))
    return counted.select(F.date_trunc("day", "start").alias("day"), "n").groupBy("day").agg(F.sum("n").alias("n"))


def stream_deduplicated(s: SparkSession, d: str) -> DataFrame:
    return drained(stream_events(s, d).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"))


def stream_static_join(s: SparkSession, d: str) -> DataFrame:
    """New rows against the customers."""
    return drained(stream_events(s, d).join(load(s, d, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_nationkey"))


def stream_interval_join(s: SparkSession, d: str) -> DataFrame:
    a = stream_events(s, d).withWatermark("ts", "1 hour").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"))
    b = stream_events(s, d).withWatermark("ts", "1 hour").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"))
    return drained(a.join(b, F.expr("ua = ub AND tb > ta AND tb <= ta + INTERVAL 10 MINUTES")).select("a", "b"))


def stream_fd_conflicts(s: SparkSession, d: str) -> DataFrame:
    """Rows that break user_id -> event_type against the user's first event."""
    return drained(first_value_conflicts(stream_events(s, d), "user_id", "event_type"))


def stream_discovery(s: SparkSession, d: str) -> DataFrame:
    """Minimal constraints kept up while the events arrive."""
    space = PredicateSpace((Group("event_id", "event_id", True), Group("ts", "ts", True), Group("event_type", "event_type", False)))
    monitor = DiscoveryMonitor(space, "event_id", fresh_path(s, "monitor-base"))
    monitor.follow(stream_events(s, d))
    return constraints_frame(s, space, monitor.constraints)


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in (stream_tumbling_counts, stream_sliding_counts, stream_sessions, stream_totals_complete, stream_totals_update, stream_late_rows, stream_deduplicated, stream_static_join, stream_interval_join, stream_fd_conflicts, stream_discovery)}


def _discovery_sql() -> str:
    from dcmine.workloads import Workload, constraints_sql

    return constraints_sql(Workload("stream", None, "SELECT * FROM events", ("event_id", "ts"), ("event_type",), ("event_id", "ts", "event_type")))


def oracle_sql() -> dict[str, str]:
    closed = "(SELECT max(ts) FROM events) - INTERVAL 2 HOUR"
    return {
        "stream_tumbling_counts": f"SELECT date_trunc('hour', ts) AS start, count(*) AS n FROM events GROUP BY 1 HAVING date_trunc('hour', ts) + INTERVAL 1 HOUR <= {closed}",
        "stream_sliding_counts": (
            f"WITH w AS (SELECT unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS start, event_type FROM events)"
            f" SELECT start, event_type, count(*) AS n FROM w GROUP BY ALL HAVING start + INTERVAL 2 HOUR <= {closed}"
        ),
        "stream_sessions": (
            "WITH g AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),"
            " n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nth FROM g)"
            " SELECT user_id, min(ts) AS start, count(*) AS n FROM n GROUP BY user_id, nth HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR"
        ),
        "stream_totals_complete": "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1",
        "stream_totals_update": "SELECT user_id, count(*) AS n FROM events GROUP BY 1",
        "stream_late_rows": f"WITH h AS (SELECT date_trunc('hour', ts) AS start, count(*) AS n FROM events GROUP BY 1 HAVING date_trunc('hour', ts) + INTERVAL 1 HOUR <= {closed}) SELECT date_trunc('day', start) AS day, CAST(sum(n) AS BIGINT) AS n FROM h GROUP BY 1",
        "stream_fd_conflicts": "SELECT key, first, found FROM (SELECT user_id AS key, first_value(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS first, event_type AS found FROM events) WHERE first <> found",
        "stream_static_join": "SELECT event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey",
        "stream_interval_join": "SELECT t.event_id AS a, u.event_id AS b FROM events t JOIN events u ON t.user_id = u.user_id AND u.ts > t.ts AND u.ts <= t.ts + INTERVAL 10 MINUTE",
        "stream_deduplicated": "SELECT DISTINCT event_id, user_id FROM events",
        "stream_discovery": _discovery_sql(),
    }
