"""Streams over events; each oracle is the batch query that the finished stream must equal."""

from __future__ import annotations

from pyspark.sql import functions as F

from rulediv.streaming import detect

QUERIES, ORACLES = {}, {}
_RULE = ("event_type = 'purchase'", "value >= 20")


def _events(s, d):
    return detect.events_stream(s, f"{d}/events.parquet")


QUERIES["q_stream_unary"] = lambda s, d: detect.drained(detect.unary_violations(_events(s, d), *_RULE).select("event_id"))
ORACLES["q_stream_unary"] = f"SELECT event_id FROM events WHERE {_RULE[0]} AND NOT coalesce({_RULE[1]}, false)"
# complete mode keeps every window, so late rows and open windows are in the result as in the batch query
QUERIES["q_stream_tumbling"] = lambda s, d: detect.drained(detect.violation_rate(_events(s, d), *_RULE, "1 hour"), "complete")
ORACLES["q_stream_tumbling"] = f"SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS n, count(*) FILTER (NOT coalesce({_RULE[1]}, false)) AS bad FROM events WHERE {_RULE[0]} GROUP BY ALL"
QUERIES["q_stream_sliding"] = lambda s, d: detect.drained(detect.violation_rate(_events(s, d), *_RULE, "1 hour", "30 minutes"), "complete")
ORACLES["q_stream_sliding"] = f"SELECT time_bucket(INTERVAL 30 MINUTE, ts) - to_minutes(30 * i) AS start, count(*) AS n, count(*) FILTER (NOT coalesce({_RULE[1]}, false)) AS bad FROM events, range(2) r(i) WHERE {_RULE[0]} GROUP BY ALL"
QUERIES["q_stream_session"] = lambda s, d: detect.drained(detect.sessions(_events(s, d), "30 minutes"), "complete")
ORACLES["q_stream_session"] = "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS new FROM events)) GROUP BY user_id, sid"
QUERIES["q_stream_dedup"] = lambda s, d: detect.drained(_events(s, d).withWatermark("ts", "10 minutes").select("ts", "event_id").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))
ORACLES["q_stream_dedup"] = "SELECT DISTINCT event_id FROM events"
QUERIES["q_stream_stream_join"] = lambda s, d: detect.drained(detect.pair_violations(_events(s, d), _events(s, d), 60))
ORACLES["q_stream_stream_join"] = "SELECT a.event_id AS tid_t, b.event_id AS tid_s FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 60 MINUTE WHERE a.event_type = 'purchase' AND b.event_type = 'error'"


def q_stream_fd_state(spark, sf_dir):
    """shard -> zone on the stream of EVENTFACT."""
    zoned = _events(spark, sf_dir).select("event_id", "ts", F.expr("user_id % 8").cast("long").alias("shard"), F.expr("CASE WHEN (event_id * 7919 + 1) % 1000 < 20 THEN 0 ELSE user_id % 8 % 3 END").cast("long").alias("zone"))
    return detect.drained(detect.dependency_violations(zoned, "shard", "zone"))


def q_stream_late_data(spark, sf_dir):
    """Rows of the stream and those that come later than ten minutes behind the greatest time, which is known only at its end: the stream writes all times, and they are counted then."""
    counted = detect.drained(_events(spark, sf_dir).withWatermark("ts", "10 minutes").select("ts")).groupBy("ts").agg(F.count(F.lit(1)).alias("c"))
    latest = counted.agg(F.max("ts").alias("m"))
    return counted.crossJoin(F.broadcast(latest)).agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.coalesce(F.sum(F.when(F.expr("ts < m - interval 10 minutes"), F.col("c"))), F.lit(0)).alias("late"))


QUERIES |= {"q_stream_fd_state": q_stream_fd_state, "q_stream_late_data": q_stream_late_data}
ORACLES["q_stream_late_data"] = "SELECT count(*) AS n, count(*) FILTER (ts < (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE) AS late FROM events"
