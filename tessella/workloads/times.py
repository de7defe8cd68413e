"""The time axis."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import views as V
from ..streaming import events as E
from .registry import add


def register() -> None:
    ev = lambda s, d: V.read(s, d, "events")
    add("stream_tumbling", lambda s, d: E.tumbling(ev(s, d)).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", "c"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS c FROM events GROUP BY 1")
    add("stream_sliding", lambda s, d: E.sliding(ev(s, d)).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"), "SELECT strftime(date_trunc('hour', ts) - to_hours(CAST(i AS INT)), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events, range(6) t(i) GROUP BY 1")
    gaps = "WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), h AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM h GROUP BY user_id, k"
    add("stream_session", lambda s, d: E.sessions(ev(s, d)).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"), gaps)
