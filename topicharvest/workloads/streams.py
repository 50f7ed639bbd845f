"""Streaming workloads: bounded runs that end with the batch answer."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..sources import fixtures as fx
from ..sources.tables import stored
from ..streaming import stream
from .classification import lang_model, rounded
from .graphs import LOG, STATE, W
from .registry import query
from .system import ALL_PROBS


@query(W + LOG + " SELECT time_bucket(INTERVAL 1 HOUR, ts) AS w_start, count(*) AS n, ((CAST(sum(CAST(round(relevance * 10000) AS BIGINT)) AS BIGINT) * 100) // count(*)) / 1000000 AS harvest FROM lg GROUP BY ALL")
def stream_tumbling(spark, d):
    return stream.bounded(stream.harvest(stream.log(spark, d), "1 hour"), "complete")


@query(W + LOG + " SELECT time_bucket(INTERVAL 10 MINUTE, ts) - to_minutes(10 * k) AS w_start, count(*) AS n, ((CAST(sum(CAST(round(relevance * 10000) AS BIGINT)) AS BIGINT) * 100) // count(*)) / 1000000 AS harvest FROM lg, (SELECT unnest(range(0, 6)) AS k) GROUP BY ALL")
def stream_sliding(spark, d):
    return stream.bounded(stream.harvest(stream.log(spark, d), "1 hour", "10 minutes"), "complete")


@query(W + LOG + ", o AS (SELECT sid, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY sid ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS b FROM lg), g AS (SELECT sid, ts, sum(b) OVER (PARTITION BY sid ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o) SELECT sid, min(ts) AS w_start, count(*) AS n FROM g GROUP BY sid, k")
def batch_sessions(spark, d):
    return stream.sessions(fx.fetch_log(spark, d).withColumn("ts", F.col("ts").cast("timestamp")))


@query(W + LOG + " SELECT DISTINCT oid FROM lg")
def stream_dedup(spark, d):
    return stream.bounded(stream.log(spark, d).select("oid").dropDuplicates(["oid"]), "append")


@query(W + LOG + " SELECT sid, count(*) AS tries, count(*) FILTER (NOT ok) AS failed FROM lg GROUP BY sid")
def stream_server_state(spark, d):
    return stream.bounded(stream.server_state(stream.log(spark, d)), "update").groupBy("sid").agg(F.max("tries").alias("tries"), F.max("failed").alias("failed"))


@query(W + LOG + ", o AS (SELECT sid, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY sid ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS b FROM lg), g AS (SELECT sid, ts, sum(b) OVER (PARTITION BY sid ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o) SELECT sid, min(ts) AS w_start, count(*) AS n FROM g GROUP BY sid, k")
def stream_sessions(spark, d):
    return stream.bounded(stream.sessions(stream.log(spark, d)), "complete")


@query(W + STATE + " SELECT topic, count(*) AS n FROM lg JOIN kd USING (oid) GROUP BY topic")
def stream_static_join(spark, d):
    """Fetches by the topic of their page: a stream joined with a stored table."""
    static = stored(spark, d, "topics of keys", lambda: fx.events_state(spark, d).select("oid", "topic"))
    return stream.bounded(stream.with_static(stream.log(spark, d), static, "oid").groupBy("topic").agg(F.count("*").alias("n")), "complete")


@query(W + LOG + " SELECT a.seq AS failed, b.seq AS again FROM lg a JOIN lg b ON a.sid = b.sid AND NOT a.ok AND b.ok AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def stream_stream_retries(spark, d):
    return stream.bounded(stream.retries(stream.log(spark, d)), "append")


@query(W + LOG + " SELECT DISTINCT oid FROM lg")
def stream_dedup_watermark(spark, d):
    return stream.bounded(stream.distinct(stream.log(spark, d), "oid", "3650 days"), "append")


CUT = "2024-01-15 12:00:00"


@query(W + LOG + f" SELECT time_bucket(INTERVAL 1 HOUR, ts) AS w_start, count(*) AS n FROM lg WHERE ts >= TIMESTAMP '{CUT}' GROUP BY ALL")
def stream_late_reports_dropped(spark, d):
    """Reports that come after the watermark has passed their window are not counted."""
    rows = stream.in_two_parts(spark, d, CUT).withWatermark("ts", "1 hour")
    windows = rows.groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    out = stream.bounded(windows.select(F.col("w.start").cast("timestamp_ntz").alias("w_start"), "n"), "update")
    return out.groupBy("w_start").agg(F.max("n").alias("n"))


@query(W + ALL_PROBS + " SELECT did, round(sum(CASE WHEN kcid = 21 THEN exp(log_prob) ELSE 0 END), 6) AS relevance FROM probs GROUP BY did")
def stream_miner(spark, d):
    """Documents as micro-batches: classified, merged, relevance of each."""
    return rounded(stream.miner(spark, f"{d}/documents.parquet", lang_model(spark, d)), relevance=6)
