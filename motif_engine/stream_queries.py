"""Registered queries of streams; the SQL is that of the same result over the whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motif_engine.catalogue_queries import occurrence_sql
from motif_engine.plans.patterns import TRIANGLE
from motif_engine.sources.graphs import table
from motif_engine.streaming import runs

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
#: Files of the source begin at these days.
CUTS = ["2024-01-11", "2024-01-21"]


def register(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        ORACLE_SQL[name] = " ".join(sql.split())


def stream(s: SparkSession, d: str, cuts=tuple(CUTS)) -> DataFrame:
    return runs.source(s, runs.staged(s, d, list(cuts)))


def at(c: str = "window.start") -> F.Column:
    return F.unix_seconds(F.col(c).cast("timestamp"))


def tumbling_edges(s: SparkSession, d: str) -> DataFrame:
    """Hours in which two users are active together: edges by hour, in complete mode."""
    found = runs.run(stream(s, d).groupBy(F.window("ts", "1 hour")).agg(F.size(F.collect_set("user_id")).alias("n")), "complete")
    return found.select(at().alias("hour"), (F.col("n") * (F.col("n") - 1) / 2).cast("long").alias("edges"))


register("stream_tumbling_edges", tumbling_edges, "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS hour, CAST(count(DISTINCT user_id) * (count(DISTINCT user_id) - 1) // 2 AS BIGINT) AS edges FROM events GROUP BY 1")


def sliding(s: SparkSession, d: str) -> DataFrame:
    found = runs.run(stream(s, d).groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.count("*").alias("events")), "complete")
    return found.select(at().alias("start"), "events")


register("stream_sliding_counts", sliding, """SELECT CAST(epoch(time_bucket(INTERVAL 15 MINUTE, ts)) AS BIGINT) - 900 * k AS start, count(*) AS events FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY 1""")


def session_users(s: SparkSession, d: str) -> DataFrame:
    """Sessions of users that half an hour without events ends."""
    found = runs.run(stream(s, d).groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("events")), "complete")
    return found.select("user_id", at("session_window.start").alias("start"), "events")


register("stream_session_users", session_users, """SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS events FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n
 FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, n""")


def late_dropped(s: SparkSession, d: str) -> DataFrame:
    """All days come in order, then a copy of the early ones, which are behind the watermark and dropped."""
    place = runs.staged(s, d, CUTS[1:])  # rows are late against the watermark of the batch before the last
    early = s.read.schema(runs.SHAPE).parquet(place).where(F.col("ts") < CUTS[0]).withColumn("event_id", F.col("event_id") + 10 ** 9)
    early.coalesce(1).write.mode("append").parquet(place)
    counted = runs.source(s, place).withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("events"))
    found = runs.run(counted, "update")  # the last row of an hour holds
    return found.groupBy("window").agg(F.max_by("events", "batch").alias("events")).select(at().alias("hour"), "events")


register("stream_late_dropped", late_dropped, "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS hour, count(*) AS events FROM events GROUP BY 1")


def dedup_edges(s: SparkSession, d: str) -> DataFrame:
    """Each user's type of event of an hour once, however often it comes within the watermark."""
    e = stream(s, d).select("user_id", "event_type", F.date_trunc("hour", "ts").alias("hour")).withWatermark("hour", "40 days")
    return runs.run(e.dropDuplicatesWithinWatermark(["user_id", "event_type", "hour"]), "append").select("user_id", "event_type", at("hour").alias("hour"))


register("stream_dedup_edges", dedup_edges, "SELECT DISTINCT user_id, event_type, CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS hour FROM events")


def static_join(s: SparkSession, d: str) -> DataFrame:
    """Events of users who are customers too, by the customer's segment."""
    users = table(s, d, "customer").select(F.col("c_custkey").cast("long").alias("user_id"), "c_mktsegment")
    return runs.run(stream(s, d).join(users, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("events")), "complete")


register("stream_static_join", static_join, "SELECT c_mktsegment, count(*) AS events FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")


def stream_join(s: SparkSession, d: str) -> DataFrame:
    """Pairs of events of one type by two users within five minutes, from two streams of the same events."""
    place = runs.staged(s, d, CUTS)
    left = runs.source(s, place).select(F.col("event_id").alias("first"), F.col("ts").alias("t"), F.col("user_id").alias("a"), F.col("event_type").alias("kind")).withWatermark("t", "40 days")
    right = runs.source(s, place).select(F.col("event_id").alias("second"), F.col("ts").alias("r"), F.col("user_id").alias("b"), F.col("event_type").alias("other")).withWatermark("r", "40 days")
    met = left.join(right, F.expr("kind = other and a < b and r between t - interval 5 minutes and t + interval 5 minutes"))
    return runs.run(met.select("first", "second"), "append").select("first", "second")


register("stream_stream_join", stream_join, """SELECT x.event_id AS first, y.event_id AS second FROM events x JOIN events y ON x.event_type = y.event_type AND x.user_id < y.user_id
 AND y.ts BETWEEN x.ts - INTERVAL 5 MINUTE AND x.ts + INTERVAL 5 MINUTE""")


def state_degree(s: SparkSession, d: str) -> DataFrame:
    return runs.run(runs.counted_by_user(stream(s, d)), "update").groupBy("user_id").agg(F.max("events").alias("events"))


register("stream_state_degree", state_degree, "SELECT user_id, count(*) AS events FROM events GROUP BY user_id")


def triangles(s: SparkSession, d: str) -> DataFrame:
    """Triangles of users by the hour, kept up to date; every one is found once, whatever the batches."""
    found = runs.incremental_triangles(s, runs.staged(s, d, CUTS))
    return found.groupBy("v_a").agg(F.count("*").alias("triangles"), F.countDistinct("v_b", "v_c").alias("different"))


register("stream_incremental_triangles", triangles, f"SELECT v_a, count(*) AS triangles, count(*) AS different FROM ({occurrence_sql('session', TRIANGLE)}) GROUP BY v_a")
