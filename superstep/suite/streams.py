"""Streaming queries: `events` by day as a file stream, each trigger taking what is there."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..registry import register
from ..streaming import incremental, sessions
from . import graph_sql as sql


@register("stream_tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    def build(s):
        w = F.window("ts", "1 hour")
        return s.groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")

    return sessions.run(spark, sf_dir, build, "complete")


@register(
    "stream_sliding",
    "SELECT b - i * INTERVAL 15 MINUTE AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 15 MINUTE, ts) AS b FROM events), range(0, 4) AS r(i) GROUP BY 1",
)
def stream_sliding(spark, sf_dir):
    def build(s):
        w = F.window("ts", "1 hour", "15 minutes")
        return s.groupBy(w).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")

    return sessions.run(spark, sf_dir, build, "complete")


@register(
    "stream_session",
    """SELECT user_id, min(ts) AS start, count(*) AS n FROM (
  SELECT *, sum(CASE WHEN p IS NULL OR ts - p >= INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s
  FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events)) GROUP BY user_id, s""",
)
def stream_session(spark, sf_dir):
    def build(s):
        w = F.session_window("ts", "30 minutes")
        return s.groupBy(w, "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")

    return sessions.run(spark, sf_dir, build, "complete")


@register("stream_dedup", "SELECT event_id FROM events")
def stream_dedup(spark, sf_dir):
    def build(s):
        return s.withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id")

    return sessions.run(spark, sf_dir, build, "append", repeat_day=3)


@register("stream_watermark_late", "SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY 1")
def stream_watermark_late(spark, sf_dir):
    """Rows of the first day arrive again behind the tenth: older than the watermark, they are dropped.

    A closing row far in the future makes the last day final; its own window stays open.
    """

    def build(s):
        w = F.window("ts", "1 day")
        counted = s.withWatermark("ts", "2 days").groupBy(w).agg(F.count(F.lit(1)).alias("n"))
        return counted.select(F.col("window.start").cast("date").alias("day"), "n")

    return sessions.run(spark, sf_dir, build, "append", late_day=1, close=True)


@register("stream_static_join", f"WITH {sql.graph('g8')} SELECT event_id, d AS degree FROM events JOIN (SELECT src, count(*) AS d FROM e GROUP BY src) ON src = user_id")
def stream_static_join(spark, sf_dir):
    from ..graph import build as g

    degrees = g.g8(spark, sf_dir).edges.groupBy("src").agg(F.count(F.lit(1)).alias("degree"))
    return sessions.run(spark, sf_dir, lambda s: s.join(degrees, F.col("user_id") == F.col("src")).select("event_id", "degree"), "append")


@register(
    "stream_stream_interval_join",
    "SELECT v.event_id AS view, p.event_id AS purchase FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts BETWEEN v.ts AND v.ts + INTERVAL 30 MINUTE",
)
def stream_stream_interval_join(spark, sf_dir):
    def build(s):
        v = s.where("event_type = 'view'").select(F.col("event_id").alias("view"), F.col("user_id").alias("vu"), F.col("ts").alias("vt")).withWatermark("vt", "1 day")
        p = s.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", "1 day")
        on = (F.col("vu") == F.col("pu")) & (F.col("pt") >= F.col("vt")) & (F.col("pt") <= F.col("vt") + F.expr("INTERVAL 30 MINUTES"))
        return v.join(p, on).select("view", "purchase")

    return sessions.run(spark, sf_dir, build, "append")


@register("stream_state_count", "SELECT user_id, count(*) AS n FROM events GROUP BY 1")
def stream_state_count(spark, sf_dir):
    """Running counts by user in arbitrary state; the last of each user is its total."""
    out = sessions.run(spark, sf_dir, sessions.running_count, "update")
    return out.groupBy("user_id").agg(F.max("n").alias("n"))


@register("stream_cc_incremental", sql.components("g2"))
def stream_cc_incremental(spark, sf_dir):
    """Arriving edges start a workset loop from their own ends, on the state kept so far."""
    return incremental.components_of_stream(spark, sf_dir)


@register("stream_workset_state", sql.components("g2"))
def stream_workset_state(spark, sf_dir):
    """The state store as the keyed index of the solution set: one micro-batch is one round."""
    return incremental.components_by_state_store(spark, sf_dir)


