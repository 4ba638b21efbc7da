"""Streaming queries: the stream's last result must equal the batch result in SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from skeletoncc import sources as S
from skeletoncc import streaming as T
from skeletoncc.catalogue.registry import query


def events(spark, d):
    return T.event_time(S.load_table(spark, d, "events"))


def text_time(df, *names):
    return df.select(*[F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) if c in names else F.col(c) for c in df.columns])


@query("stream_tumbling", "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    out = T.replay(spark, events(spark, d), lambda s: T.stream_counts(T.with_lateness(s, "1 day"), "1 hour"))
    return text_time(out, "start").select("start", "event_type", "n")


@query("stream_sliding", "SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS w FROM events) GROUP BY ALL")
def stream_sliding(spark, d):
    out = T.replay(spark, events(spark, d), lambda s: T.stream_counts(T.with_lateness(s, "1 day"), "2 hours", "1 hour"))
    return text_time(out, "start").select("start", "event_type", "n")


@query("stream_session", """SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM (
  SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
    SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""")
def stream_session(spark, d):
    out = T.replay(spark, events(spark, d), lambda s: T.stream_sessions(T.with_lateness(s, "400 days"), "30 minutes"))
    return text_time(out, "start").select("start", "user_id", "n")


@query("stream_norms", "SELECT user_id AS id, round(sum(value * value), 2) AS norm FROM events GROUP BY 1")
def stream_norms(spark, d):
    cells = S.load_table(spark, d, "events").select(F.col("user_id").alias("row_id"), F.col("event_id").alias("col_id"), "value")
    return T.replay(spark, cells, lambda s: T.stream_norms(s, "row")).select("id", F.round("norm", 2).alias("norm"))


@query("stream_static_join", "SELECT (user_id % 3)::INTEGER AS cluster, count(*) AS n FROM events GROUP BY 1")
def stream_static_join(spark, d):
    labels = S.load_table(spark, d, "events").select(F.col("user_id").alias("id")).distinct().select("id", F.pmod("id", F.lit(3)).cast("int").alias("cluster"))
    return T.replay(spark, events(spark, d), lambda s: T.stream_join_labels(s, labels, "user_id").groupBy("cluster").agg(F.count("*").alias("n")))


@query("stream_dedup", "SELECT DISTINCT event_id FROM events")
def stream_dedup(spark, d):
    twice = events(spark, d).select("event_id", "ts")
    return T.replay(spark, twice.unionByName(twice), lambda s: T.stream_dedup(T.with_lateness(s, "400 days"), "event_id").select("event_id"), mode="append")
