"""Queries that run a stream to its end; their twins are batch SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.scratch import keeper
from ..operators.index import build_index
from ..streaming.streams import answer_requests, events_with_time, reservoir, run_to_end, table_stream
from ..workloads import instance
from .methods import J
from .registry import Registry

q = Registry()


@q("SELECT event_type, epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS start, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    e = events_with_time(table_stream(spark, sf_dir, "events"))
    out = run_to_end(e.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n")), "tumbling", "complete")
    return out.select("event_type", F.unix_micros("window.start").alias("start"), "n")


@q("SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL (k) HOUR) AS start, count(*) AS n FROM events, (VALUES (0), (1)) t(k) GROUP BY ALL")
def stream_sliding(spark, sf_dir):
    e = events_with_time(table_stream(spark, sf_dir, "events"))
    out = run_to_end(e.groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n")), "sliding", "complete")
    return out.select(F.unix_micros("window.start").alias("start"), "n")


@q("""WITH g AS (SELECT user_id, ts, CASE WHEN ts > lag(ts) OVER w + INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM g)
SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def stream_session(spark, sf_dir):
    e = events_with_time(table_stream(spark, sf_dir, "events"))
    out = run_to_end(e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n")), "session", "complete")
    return out.select("user_id", F.unix_micros("session_window.start").alias("start"), "n")


@q("SELECT DISTINCT user_id, event_type FROM events")
def stream_watermark_dedup(spark, sf_dir):
    e = events_with_time(table_stream(spark, sf_dir, "events"), "365 days")
    return run_to_end(e.dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"), "dedup")


@q("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def stream_join(spark, sf_dir):
    s = lambda kind, p: events_with_time(table_stream(spark, sf_dir, "events"), "2 hours").filter(F.col("event_type") == kind).select(F.col("event_id").alias(p), F.col("user_id").alias(f"u{p}"), F.col("ts").alias(f"t{p}"))
    a, b = s("click", "a"), s("purchase", "b")
    return run_to_end(a.join(b, F.expr("ua = ub and tb >= ta and tb <= ta + interval 1 hour")).select("a", "b"), "join")


@q("SELECT event_type AS key, count(*) AS n, 5 AS kept FROM events GROUP BY 1")
def stream_reservoir(spark, sf_dir):
    out = run_to_end(reservoir(table_stream(spark, sf_dir, "events"), "event_type", "event_id", 5, 3), "reservoir", "update")
    return out.select("key", "n", F.size("items").alias("kept"))


@q(f"SELECT CAST(100 * count(DISTINCT user_id) AS BIGINT) AS draws, count(DISTINCT user_id) AS ops FROM {J['w4']}")
def stream_requests(spark, sf_dir):
    ix = build_index(instance(spark, sf_dir, "w4"), ["u"], keep=keeper("stream-w4"))
    asked = table_stream(spark, sf_dir, "customer").select(F.col("c_custkey").alias("op_id"), F.col("c_custkey").alias("u"), F.lit(100).cast("long").alias("k"))
    out = answer_requests(ix, asked, 3).filter("not is_nil")
    return out.agg(F.count(F.lit(1)).alias("draws"), F.countDistinct("op_id").alias("ops"))
