"""Stream queries over the events table, run to the end, with what a batch over the same rows gives."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from skewjoin.registry import register
from skewjoin.sources.scratch import Scratch
from skewjoin.sources.tables import load
from skewjoin.streaming import probes


def ended(spark, stream, mode="complete"):
    where = f"{Scratch(spark, 'stream').root}/checkpoint"
    return probes.to_table(stream, f"stream_{uuid.uuid4().hex[:10]}", where, mode)


def events(spark, d):
    return probes.source(spark, f"{d}/events.parquet")


@register("stream_static_count", "SELECT user_id, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def _(spark, d):
    build = load(spark, d, "customer", ["c_custkey", "c_nationkey"]).withColumnRenamed("c_custkey", "k")
    return ended(spark, probes.probe_static(events(spark, d), build, "k", "user_id").groupBy("user_id").agg(F.sum("f").alias("n")))


@register("stream_tumbling", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _(spark, d):
    return ended(spark, probes.tumbling(events(spark, d))).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@register("stream_sliding", "SELECT s AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('day', ts)::TIMESTAMP, (date_trunc('day', ts) - INTERVAL 1 DAY)::TIMESTAMP]) AS s FROM events) GROUP BY 1, 2")
def _(spark, d):
    return ended(spark, probes.sliding(events(spark, d))).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@register("stream_session", """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 1 DAY THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g)
SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, s""")
def _(spark, d):
    return ended(spark, probes.sessions(events(spark, d))).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


@register("stream_growing_store", "SELECT user_id AS key, count(*) AS n, sum(value::DECIMAL(18,6))::DECIMAL(28,3) AS total FROM events GROUP BY 1")
def _(spark, d):
    last = ended(spark, probes.growing_store(events(spark, d), "user_id", "value"), "update")
    return last.groupBy("key").agg(F.max("n").alias("n"), F.max_by("total", "n").cast("decimal(28,3)").alias("total"))


@register("stream_dedup", "SELECT count(DISTINCT event_id) AS n FROM events")
def _(spark, d):
    return ended(spark, probes.deduplicated(events(spark, d), ["event_id"]), "append").agg(F.count(F.lit(1)).alias("n"))


@register("stream_paired", "SELECT count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(spark, d):
    return ended(spark, probes.paired(events(spark, d), events(spark, d), "user_id"), "append").agg(F.count(F.lit(1)).alias("pairs"))


@register("stream_running_profile", "WITH f AS (SELECT user_id, count(*) AS f FROM events GROUP BY 1) SELECT sum(f)::BIGINT AS n, max(u) AS most_keys, max(f) AS max_f FROM f, (SELECT count(*) AS u FROM f)")
def _(spark, d):
    """What the advisor reads after each batch of the stream; one file is one batch."""
    seen = []
    probes.running_profile(events(spark, d), "user_id", seen, f"{Scratch(spark, 'stream').root}/checkpoint")
    rows = spark.createDataFrame([(r["n"], r["u"], r["max_f"]) for r in seen], "n long, u long, max_f long")
    return rows.agg(F.sum("n").alias("n"), F.max("u").alias("most_keys"), F.max("max_f").alias("max_f"))
