"""Streaming queries: the events as a stream, run over all that is there, read back as a table."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..session import table
from ..streaming import streams as S

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = sql
        return f

    return keep


MICROS = F.unix_micros


@register("stream_tumbling", "SELECT CAST(date_trunc('day', ts) AS DATE) AS day, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def stream_tumbling(spark, sf):
    t = S.run_available(S.tumbling(S.events_stream(spark, sf)), "complete")
    return t.select(F.col("window.start").cast("date").alias("day"), "event_type", "n", F.round("total", 4).alias("total"))


@register("stream_sliding", "SELECT day, count(*) AS n FROM (SELECT CAST(date_trunc('day', ts) AS DATE) - CAST(k AS INTEGER) AS first_day, * FROM events, (SELECT unnest([0, 1]) AS k)) x, LATERAL (SELECT first_day AS day) GROUP BY 1")
def stream_sliding(spark, sf):
    t = S.run_available(S.sliding(S.events_stream(spark, sf)), "complete")
    return t.select(F.col("window.start").cast("date").alias("day"), "n")


@register(
    "stream_session_mbr",
    "WITH g AS (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w < 21600000000 THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS xl, epoch_us(max(ts)) AS xu, round(min(value), 6) AS yl, round(max(value), 6) AS yu, count(*) AS n FROM s GROUP BY user_id, k",
)
def stream_session_mbr(spark, sf):
    t = S.run_available(S.session_boxes(S.events_stream(spark, sf)), "complete")
    return t.select("user_id", MICROS("xl").alias("xl"), MICROS("xu").alias("xu"), F.round("yl", 6).alias("yl"), F.round("yu", 6).alias("yu"), "n")


@register("stream_static_window", "SELECT CAST(w AS INTEGER) AS w, event_id FROM events, (SELECT w, (SELECT epoch_us(min(ts)) / 86400000000.0 FROM events) + w * 5 AS x0 FROM (SELECT unnest(range(0, 4)) AS w)) q WHERE epoch_us(ts) / 86400000000.0 BETWEEN x0 AND x0 + 2 AND value BETWEEN 1 AND 5")
def stream_static_window(spark, sf):
    x = table(spark, sf, "events").agg(F.min(MICROS(F.col("ts").cast("timestamp")) / F.lit(86_400_000_000.0))).first()[0]
    w = spark.createDataFrame([(k, x + k * 5, x + k * 5 + 2, 1.0, 5.0) for k in range(4)], "w int, x0 double, x1 double, y0 double, y1 double")
    return S.run_available(S.in_static_windows(S.events_stream(spark, sf), w)).drop("batch")


@register("stream_interval_join", "WITH k AS (SELECT min(event_type) AS a, max(event_type) AS b FROM events) SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR, k WHERE a.event_type = k.a AND b.event_type = k.b")
def stream_interval_join(spark, sf):
    k = table(spark, sf, "events").agg(F.min("event_type"), F.max("event_type")).first()
    return S.run_available(S.interval_pairs(S.events_stream(spark, sf), k[0], k[1])).drop("batch")


@register("stream_dedup", "SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup(spark, sf):
    return S.run_available(S.deduplicated(S.events_stream(spark, sf), "user_id", "event_type")).drop("batch")


@register("stream_best_so_far", 'SELECT event_type AS query, round(max(value), 6) AS best FROM events GROUP BY 1')
def stream_best_so_far(spark, sf):
    """The value of an event stands for a result's similarity, its type for the query."""
    results = S.events_stream(spark, sf).select(F.col("event_type").alias("query"), F.col("value").alias("similarity"))
    return S.run_available(S.best_so_far(results), "update").groupBy("query").agg(F.round(F.max("best"), 6).alias("best"))
