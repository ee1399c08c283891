"""Streaming queries; a bounded replay gives the same rows as the batch query."""

from __future__ import annotations

from pyspark.sql import functions as F

from fairseed.catalog import query
from fairseed.catalog import sql as S
from fairseed.streaming import events as E


def _ntz(df, *cols):
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in cols})


@query("SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling_activity(spark, d):
    return _ntz(E.replay(E.tumbling(E.stream(spark, E.slices(spark, d)))), "day")


@query("SELECT (time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR)::TIMESTAMP AS start, event_type, count(*) AS n FROM events, range(0, 4) t(k) GROUP BY 1, 2")
def stream_sliding_activity(spark, d):
    return _ntz(E.replay(E.sliding(E.stream(spark, E.slices(spark, d)))), "start")


@query(
    "WITH e AS (SELECT *, ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR AS new FROM events), s AS (SELECT user_id, ts, sum(CASE WHEN new THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) "
    "SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM s GROUP BY user_id, k"
)
def stream_session_users(spark, d):
    return _ntz(E.replay(E.sessions(E.stream(spark, E.slices(spark, d)))), "start")


@query(S.USERS)
def stream_edges_interval(spark, d):
    path = E.slices(spark, d)
    return E.replay(E.interval_edges(E.stream(spark, path)), "append").distinct()


@query("SELECT count(*) AS n FROM events")
def stream_first_seen(spark, d):
    return E.replay(E.first_seen(E.stream(spark, E.slices(spark, d))), "append").agg(F.count("*").alias("n"))


@query("SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def stream_activity_state(spark, d):
    return E.replay(E.activity_state(E.stream(spark, E.slices(spark, d))), "append").groupBy("user_id").agg(F.max("n").alias("n"))


@query("SELECT k::BIGINT AS batch, CASE WHEN k = 0 THEN 0 ELSE (SELECT count(*) FROM events WHERE day(ts) = 2 AND event_id % 2 = 0) END::BIGINT AS late FROM range(0, 2) t(k)")
def stream_late_counts(spark, d):
    return E.late_rows(spark, d)


@query(f"SELECT src AS node_id, count(*) AS d FROM ({S.USERS}) GROUP BY src ORDER BY 2 DESC, 1 LIMIT 5")
def stream_reseed(spark, d):
    return E.reseed(E.interval_edges(E.stream(spark, E.slices(spark, d))))
