"""Streaming queries; each one's SQL is its batch equivalent."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..sources.tables import load
from ..streaming import events as E
from . import core_queries as core
from .catalogue import _SESS, shared_path
from .registry import query


def _path(d):
    return f"{d}/events.parquet"


def _start(c):
    return F.date_format(c, "yyyy-MM-dd HH:mm").alias("start")


@query("stream_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def stream_tumbling(spark, d):
    got = E.run(E.tumbling(E.read_events(spark, _path(d))), shared_path(spark, "tumbling"), "update")
    return E.newest(got, ["start", "event_type"]).select(_start("start"), "event_type", "n", F.round("total", 4).alias("total"))


@query("stream_sliding", "SELECT strftime(w, '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT *, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS w FROM events) GROUP BY 1, 2")
def stream_sliding(spark, d):
    got = E.run(E.tumbling(E.read_events(spark, _path(d)), "2 days", "1 day"), shared_path(spark, "sliding"), "update")
    return E.newest(got, ["start", "event_type"]).select(_start("start"), "event_type", "n", F.round("total", 4).alias("total"))


@query("stream_session", f"WITH {_SESS} SELECT user_id, strftime(lo, '%Y-%m-%d %H:%M') AS start, n FROM ss")
def stream_session(spark, d):
    """Sessions in append mode; a watermark longer than the data would hold them back, so a last file far ahead in time,
    of a user that does not exist, closes them."""
    path = shared_path(spark, "session_input")
    e = load(spark, d, "events")
    e.coalesce(1).write.parquet(f"{path}/a")
    last = e.agg(F.max("ts").alias("ts")).select(F.lit(-1).cast("bigint").alias("event_id"), (F.col("ts") + F.expr("INTERVAL 90 DAYS")).alias("ts"), F.lit(-1).cast("bigint").alias("user_id"), F.lit("end").alias("event_type"), F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
    last.coalesce(1).write.parquet(f"{path}/b")
    got = E.run(E.session_counts(E.read_events(spark, f"{path}/*", 1)), shared_path(spark, "session"))
    return got.filter("user_id >= 0").select("user_id", _start("start"), "n")


@query("stream_dedup", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_dedup(spark, d):
    """Every event arrives twice and is counted once."""
    twice = E.read_events(spark, _path(d), watermark="40 days").union(E.read_events(spark, _path(d), watermark="40 days"))
    once = twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")
    return E.run(once, shared_path(spark, "dedup")).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("stream_late", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events WHERE ts >= TIMESTAMP '2024-01-16' GROUP BY 1, 2")
def stream_late(spark, d):
    """The second half of the month arrives first; what comes after it is too late for a watermark of a day."""
    path, e = shared_path(spark, "late_input"), load(spark, d, "events")
    half = F.lit("2024-01-16").cast("timestamp_ntz")
    last = F.lit("2024-01-30").cast("timestamp_ntz")
    e.filter((F.col("ts") >= half) & (F.col("ts") < last)).coalesce(1).write.parquet(f"{path}/a")
    e.filter(F.col("ts") >= last).coalesce(1).write.parquet(f"{path}/a2")  # a batch's own rows count against the watermark of the one before
    e.filter(F.col("ts") < F.lit("2024-01-15").cast("timestamp_ntz")).coalesce(1).write.parquet(f"{path}/b")
    got = E.run(E.tumbling(E.read_events(spark, f"{path}/*", 1)), shared_path(spark, "late"), "update")
    return E.newest(got, ["start", "event_type"]).select(_start("start"), "event_type", "n", F.round("total", 4).alias("total"))


@query("stream_static_assign", core._cluster_sql(core.EVENTS5, 3, 3))
def stream_static_assign(spark, d):
    """A stream of events, turned into series and assigned to centroids fitted before."""
    model = core.fit(core.z(spark, d, core.EVENTS5), 3)
    got = E.run(E.read_events(spark, _path(d)), shared_path(spark, "assign"), each=E.assign_batches(model))
    return core._assignment(E.newest(got, ["series_id"]))


@query("stream_stream_join", "SELECT e.event_id AS error_id, p.event_id AS purchase_id FROM events e JOIN events p ON e.user_id = p.user_id AND e.event_type = 'error' AND p.event_type = 'purchase' AND p.ts > e.ts AND p.ts <= e.ts + INTERVAL 1 HOUR")
def stream_stream_join(spark, d):
    return E.run(E.error_then_purchase(E.read_events(spark, _path(d)), E.read_events(spark, _path(d))), shared_path(spark, "pairs")).select("error_id", "purchase_id")


@query("stream_stateful_series", "SELECT user_id, n, round(total, 4) AS total, round(peak, 4) AS peak FROM (SELECT user_id, sum(n)::BIGINT AS n, sum(v) AS total, greatest(max(v), CASE WHEN count(*) < 30 THEN 0.0 ELSE max(v) END) AS peak FROM (SELECT user_id, ts::DATE AS day, count(*) AS n, sum(value) AS v FROM events GROUP BY 1, 2) GROUP BY 1)")
def stream_stateful_series(spark, d):
    got = E.newest(E.run(E.stateful_series(E.read_events(spark, _path(d))), shared_path(spark, "stateful"), "update"), ["user_id"])
    return got.select("user_id", "n", F.round(F.aggregate("values", F.lit(0.0), lambda a, x: a + x), 4).alias("total"), F.round(F.array_max("values"), 4).alias("peak"))


@query("stream_source", "SELECT (c_custkey % 3)::VARCHAR AS label, count(*) AS n FROM customer GROUP BY 1")
def stream_source(spark, d):
    """A planted series for every customer, from the source as a stream, joined with the table."""
    from ..sources.datasource import register

    register(spark)
    keys = load(spark, d, "customer").select("c_custkey")
    most = keys.agg(F.coalesce(F.max("c_custkey") + 1, F.lit(0))).first()[0]
    stream = spark.readStream.format("shape_synth").option("n", most).option("partitions", spark.sparkContext.defaultParallelism).option("per_batch", most).load().select("series_id", "label")
    known = stream.join(keys, F.col("series_id") == F.col("c_custkey"), "left_semi")
    return E.run(known, shared_path(spark, "source")).groupBy("label").agg(F.count(F.lit(1)).alias("n"))
