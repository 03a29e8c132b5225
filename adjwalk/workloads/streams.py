"""Streaming queries, each against the answer of the batch."""

from __future__ import annotations

from pyspark.sql import functions as F

from adjwalk import schemas
from adjwalk.operators import follow, transition
from adjwalk.plans.mix import FOLLOW_ALPHA, FOLLOW_BETA
from adjwalk.registry import query
from adjwalk.streaming import graphs, replay
from adjwalk.workloads.common import SQL_EVENTS, SQL_SENTENCES, listed, sql_edges, sql_flow, sql_follow, sql_top, sql_z, table, with_


def _events(spark, sf_dir):
    return replay.source(spark, sf_dir, "events", schemas.EVENTS).withColumn("ts", F.col("ts").cast("timestamp"))


def _flushed(windows, *keys):
    """Append mode emits a window once the watermark passes it; complete mode has them all at the end."""
    return replay.keep_counts(windows).select(*keys, F.col("window.start").cast("timestamp_ntz").alias("start"), "n", F.round("v", 4).alias("v"))


_SUMS = "count(*) AS n, round(sum(value), 4) AS v"


@query("stream_tumbling", f"SELECT event_type, time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01') AS start, {_SUMS} FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    got = _events(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("v"))
    return _flushed(got, "event_type")


@query(
    "stream_sliding",
    f"""SELECT event_type, time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01') - o * INTERVAL '1 day' AS start, {_SUMS} FROM events, (VALUES (0), (1)) g(o) GROUP BY ALL""",
)
def stream_sliding(spark, sf_dir):
    got = _events(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "2 days", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("v"))
    return _flushed(got, "event_type")


@query(
    "stream_session",
    """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '1 day' THEN 0 ELSE 1 END AS new FROM events),
    s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
    SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""",
)
def stream_session(spark, sf_dir):
    got = _events(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "1 day"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return replay.keep_counts(got).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


@query("stream_late", "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type")
def stream_late(spark, sf_dir):
    """Repeats inside the watermark count once: every event is sent twice."""
    events = _events(spark, sf_dir)
    twice = events.select("event_id", "event_type", "ts", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy"))
    once = twice.withWatermark("ts", "365 days").dropDuplicatesWithinWatermark(["event_id"])
    return replay.to_table(once.select("event_type", "event_id")).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("stream_graph", with_(SQL_SENTENCES, sql_edges(1, 2), "SELECT * FROM edges"))
def stream_graph(spark, sf_dir):
    """The gap graphs of documents: each batch of arriving files adds its counts."""
    docs = replay.source(spark, sf_dir, "documents", schemas.DOCUMENTS)
    return replay.add_up(docs, lambda batch: graphs.edge_counts(graphs.document_pairs(batch, (1, 2))))


_PASSED = SQL_EVENTS.replace("FROM events", "FROM events WHERE epoch_us(ts) <= ((SELECT max(epoch_us(ts)) FROM events) // 1000 - 3600000) * 1000")


def _followers(spark, sf_dir, flush=None):
    plan = lambda events: graphs.event_pairs(events.withColumn("ts", F.col("ts").cast("timestamp")), (1, 2, 3))
    pairs = replay.in_time(spark, sf_dir, "events", schemas.EVENTS, plan, flush=flush)
    return listed(follow.top(transition.flow(graphs.edge_counts(pairs)), None, 5, True))


@query("stream_follow", with_(_PASSED, sql_edges(1, 2, 3), sql_flow(), sql_z(FOLLOW_ALPHA, seeds=None), sql_follow(FOLLOW_BETA), sql_top(5, True)))
def stream_follow(spark, sf_dir):
    """Followers of event types from pairs that a stateful operator emits across micro-batches, up to the last watermark."""
    return _followers(spark, sf_dir)


@query("stream_follow_all", with_(SQL_EVENTS, sql_edges(1, 2, 3), sql_flow(), sql_z(FOLLOW_ALPHA, seeds=None), sql_follow(FOLLOW_BETA), sql_top(5, True)))
def stream_follow_all(spark, sf_dir):
    """The same with the last hour: a row past the end takes the watermark over all events."""
    end = table(spark, sf_dir, "events").agg(F.max("ts").alias("ts")).where("ts is not null")
    mark = end.select(*[(F.col("ts") + F.expr("interval 2 hours")).alias("ts") if f.name == "ts" else F.lit(0 if f.name == "event_id" else None).cast(f.dataType).alias(f.name) for f in schemas.EVENTS.fields])
    return _followers(spark, sf_dir, mark)
