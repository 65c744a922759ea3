"""Streaming queries, drained to the end so that they equal their batch form."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..streaming import jobs

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, run, oracle: str | None = None) -> None:
    QUERIES[name] = run
    if oracle is not None:
        ORACLE_SQL[name] = oracle


register(
    "stream_tumbling_edges",
    lambda spark, d: jobs.drain(jobs.windowed_edges(jobs.source(spark, d, "events"), "6 hours"), "complete"),
    "SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS start, user_id, event_type, count(*) AS n FROM events GROUP BY ALL",
)
register(
    "stream_sliding_edges",
    lambda spark, d: jobs.drain(jobs.windowed_edges(jobs.source(spark, d, "events"), "6 hours", "3 hours"), "complete").groupBy("start").agg(F.sum("n").alias("n")),
    "SELECT start, sum(n)::BIGINT AS n FROM (SELECT unnest([s, s - INTERVAL 3 HOUR]) AS start, n FROM (SELECT time_bucket(INTERVAL 3 HOUR, ts, TIMESTAMP '1970-01-01') AS s, count(*) AS n FROM events GROUP BY 1)) GROUP BY start",
)
register(
    "stream_session_edges",
    lambda spark, d: jobs.drain(jobs.sessions(jobs.source(spark, d, "events")), "complete"),
    """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 2 HOUR AS "end", count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s
    FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""",
)
register("stream_dedup_edges", lambda spark, d: jobs.drain(jobs.distinct_edges(jobs.source(spark, d, "events"))), "SELECT DISTINCT user_id AS src, date_trunc('hour', ts)::TIMESTAMP AS dst FROM events")
register("stream_degrees", lambda spark, d: jobs.drain(jobs.degree_updates(jobs.source(spark, d, "events")), "update"), "SELECT user_id, count(DISTINCT date_trunc('hour', ts)) AS degree FROM events GROUP BY user_id")
register(
    "stream_static_join",
    lambda spark, d: jobs.drain(jobs.with_table(jobs.source(spark, d, "events").select("event_id", "user_id"), spark.read.parquet(f"{d}/customer.parquet").select("c_custkey", "c_mktsegment"), "user_id", "c_custkey").select("event_id", "c_mktsegment")),
    "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey",
)
register(
    "stream_stream_join",
    lambda spark, d: jobs.drain(jobs.followed(jobs.source(spark, d, "events"), "purchase", "error")),
    """SELECT a.user_id, a.event_id AS "first", b.event_id AS "then" FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE
    WHERE a.event_type = 'purchase' AND b.event_type = 'error'""",
)
register("stream_set_cover", lambda spark, d: jobs.stream_set_cover(jobs.source(spark, d, "lineitem"), "l_partkey", "l_suppkey", 5))
