"""Streaming queries: drained to the end, so that they equal the batch answer."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans import forward
from ..plans import series as prep
from ..registry import query
from ..streaming import streams
from .tree import DETAIL, tree

V = "cast(round(value * 100) AS bigint)"
EXTREMES = f"min({V}) AS vmin, max({V}) AS vmax, min_by({V}, event_id) AS first_v, max_by({V}, event_id) AS last_v, count(*) AS n"


@query("stream_tumbling", f"SELECT * FROM (SELECT date_trunc('hour', ts) AS start, {EXTREMES} FROM events GROUP BY 1)")
def stream_tumbling(spark, sf_dir):
    s = streams.events_stream(spark, sf_dir, closing=True).withWatermark("ts", "1 hour")
    return streams.drain(streams.extrema(s, F.window("ts", "1 hour")))


@query("stream_sliding", f"SELECT * FROM (SELECT date_trunc('hour', ts) - d * INTERVAL 1 HOUR AS start, {EXTREMES} FROM events, (VALUES (0), (1)) t(d) GROUP BY 1)")
def stream_sliding(spark, sf_dir):
    s = streams.events_stream(spark, sf_dir, closing=True).withWatermark("ts", "1 hour")
    return streams.drain(streams.extrema(s, F.window("ts", "2 hours", "1 hour")))


@query("stream_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k")
def stream_session(spark, sf_dir):
    s = streams.events_stream(spark, sf_dir, closing=True).withWatermark("ts", "1 hour")
    found = s.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return streams.drain(found.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n"))


@query("stream_dedup", "SELECT event_id, user_id FROM events")
def stream_dedup(spark, sf_dir):
    """Each event comes twice in its file, and some once more in the next file: within the watermark, or too late."""
    s = streams.events_stream(spark, sf_dir, late=True).withWatermark("ts", "1 hour")
    twice = s.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1))))
    return streams.drain(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"))


@query("stream_static_join", "SELECT event_type, cast(sum(cast(round(value * 100) AS bigint)) AS bigint) AS total FROM events JOIN customer ON user_id = c_custkey WHERE c_mktsegment = 'BUILDING' GROUP BY 1")
def stream_static_join(spark, sf_dir):
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").where("c_mktsegment = 'BUILDING'").select("c_custkey")
    s = streams.events_stream(spark, sf_dir)
    return streams.drain_latest(s.join(c, F.col("user_id") == F.col("c_custkey")).groupBy("event_type").agg(F.sum(prep.cents("value")).alias("total")), "event_type")


@query("stream_state_extent", f"SELECT event_type, min({V}) AS vmin, max({V}) AS vmax, count(*) AS n FROM events GROUP BY 1")
def stream_state_extent(spark, sf_dir):
    return streams.drain_latest(streams.running_extent(streams.events_stream(spark, sf_dir)), "event_type")


@query("stream_pyramid", f"WITH {tree('ev')}, {DETAIL} SELECT * FROM detail")
def stream_pyramid(spark, sf_dir):
    upkeep = streams.Upkeep(spark)
    s = streams.events_stream(spark, sf_dir)
    s.select(F.lit("ev").alias("series_id"), F.col("event_id").alias("i"), prep.cents("value").alias("v")).writeStream.foreachBatch(upkeep.ingest).option("checkpointLocation", streams.scratch(spark)).trigger(availableNow=True).start().awaitTermination()
    return forward.part(upkeep.pyramid(), "detail")
