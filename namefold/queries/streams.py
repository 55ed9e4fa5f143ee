"""Streaming queries, each held against its batch twin."""

from __future__ import annotations

from pyspark.sql import functions as F

from namefold.sources import workloads as W
from namefold.streaming import streams as S


def _events(s, d, **o):
    return S.read_events(s, S.event_files(s, d, **o))


def _time(df, *cols):
    return df.drop("_batch").withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm:ss") for c in cols})


def _complete(df):
    """The last batch of a complete-mode query."""
    return df.where(F.col("_batch") == df.agg(F.max("_batch")).first()[0])


def _pairs(s, d):
    out = S.run_to_end(S.stream_pairs(S.event_features(_events(s, d)), 50), "append")
    return out.groupBy("feature", "a", "b").agg(F.sum("change").alias("n")).where("n > 0").groupBy("a", "b").agg(F.count("*").alias("k"))


def _labels(s, d):
    users = W.table(s, d, "events").select("user_id").distinct()
    clusters = users.select(F.explode(F.array(F.format_string("user %d/0", "user_id"), F.format_string("user %d/1", "user_id"))).alias("name"), F.format_string("user %d", "user_id").alias("cluster")).where("cluster <> 'user 7'")
    return S.run_to_end(S.label_stream(_events(s, d), clusters)).drop("_batch")


def _corrected(s, d):
    fixes = _events(s, d).where("event_id % 5 = 0").withColumn("ts", F.col("ts") + F.expr("INTERVAL 1 hour")).withColumn("value", F.col("value") + 1)
    return S.run_to_end(S.corrected(_events(s, d), fixes)).select("event_id", F.round("value", 4).alias("value"), F.round("new_value", 4).alias("new_value"))


QUERIES = {
    "stream_dedup": lambda s, d: S.run_to_end(S.stream_dedup(_events(s, d, late=True), "400 days")).groupBy("event_type").agg(F.count("*").alias("n")),
    "stream_tumbling": lambda s, d: _time(_complete(S.run_to_end(S.tumbling_counts(_events(s, d)), "complete")), "start"),
    "stream_sliding": lambda s, d: _time(_complete(S.run_to_end(S.tumbling_counts(_events(s, d), "2 days", "1 day"), "complete")), "start"),
    "stream_late": lambda s, d: S.run_to_end(S.tumbling_counts(_events(s, d, late=True), "1 day", None, "1 hour"), "append").groupBy("event_type").agg(F.sum("n").alias("n")),
    "stream_sessions": lambda s, d: _time(_complete(S.run_to_end(S.session_counts(_events(s, d)), "complete")), "start", "end"),
    "stream_pairs": _pairs,
    "stream_labels": _labels,
    "stream_corrections": _corrected,
}
ORACLES = {
    "stream_dedup": "SELECT event_type, count(*) AS n FROM events GROUP BY event_type",
    "stream_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": "SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts)::TIMESTAMP, date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY]) AS w, event_type FROM events) GROUP BY ALL",
    "stream_sessions": "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS n FROM events), s AS (SELECT user_id, ts, sum(n) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL 30 MINUTE, '%Y-%m-%d %H:%M:%S') AS \"end\", count(*) AS n FROM s GROUP BY user_id, k",
    "stream_pairs": "WITH f AS (SELECT DISTINCT event_type || '|' || (props::JSON ->> '$.k') AS x, printf('user %d/%d', user_id, event_id % 2) AS name FROM events), c AS (SELECT x FROM f GROUP BY x HAVING count(*) <= 50) SELECT l.name AS a, r.name AS b, count(*) AS k FROM f l JOIN f r ON l.x = r.x AND l.name < r.name JOIN c ON c.x = l.x GROUP BY ALL",
    "stream_labels": "SELECT event_id, printf('user %d/%d', user_id, event_id % 2) AS name, CASE WHEN user_id = 7 THEN printf('user 7/%d', event_id % 2) ELSE printf('user %d', user_id) END AS cluster FROM events",
    "stream_corrections": "SELECT event_id, round(value, 4) AS value, round(value + 1, 4) AS new_value FROM events WHERE event_id % 5 = 0",
}
