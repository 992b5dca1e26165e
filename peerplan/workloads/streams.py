"""Streams over the events table, each run to its end, and the same windows on batches."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from peerplan.functions.hashing import part_of_sql
from peerplan.sources.sinks import shared_folder
from peerplan.sources.tables import Tables
from peerplan.streaming import messages as S
from peerplan.workloads.registry import query


def _batch(spark, sf_dir):
    return S.with_event_time(Tables(spark, sf_dir).events)


@query("SELECT count(*) AS n, count(DISTINCT event_id) AS ids FROM events")
def stream_scan(spark, sf_dir):
    return S.run_to_table(S.event_stream(spark, sf_dir).select("event_id")).agg(F.count("*").alias("n"), F.count_distinct("event_id").alias("ids"))


@query(f"SELECT CAST(part_id AS INTEGER) AS part_id, peer_id, CAST(turn AS INTEGER) AS turn FROM (SELECT part_id, peer_id, row_number() OVER (PARTITION BY part_id ORDER BY t, peer_id) AS turn FROM (SELECT {part_of_sql('user_id', 4)} AS part_id, user_id AS peer_id, min(ts) AS t FROM events GROUP BY ALL)) WHERE turn <= 3")
def stream_collect(spark, sf_dir):
    return S.run_to_table(S.collect_stream(S.event_stream(spark, sf_dir), 4, 3))


@query("SELECT count(*) AS n FROM events")
def stream_late(spark, sf_dir):
    """All events are in order in one file, so none is late for a deadline of an hour."""
    got = S.run_to_table(S.windowed(S.event_stream(spark, sf_dir), "tumbling", "1 day", lateness="1 hour"), "complete")
    return got.agg(F.sum("n").alias("n"))


@query("SELECT date_trunc('day', ts) AS start, date_trunc('day', ts) + INTERVAL 1 DAY AS \"end\", event_type, count(*) AS n FROM events GROUP BY ALL")
def win_tumbling(spark, sf_dir):
    return S.windowed(_batch(spark, sf_dir), "tumbling", "1 day")


@query("SELECT date_trunc('hour', ts) - to_hours(CAST(k AS INTEGER)) AS start, date_trunc('hour', ts) - to_hours(CAST(k AS INTEGER)) + INTERVAL 2 HOUR AS \"end\", event_type, count(*) AS n FROM events, range(2) AS t(k) GROUP BY ALL")
def win_sliding(spark, sf_dir):
    return S.windowed(_batch(spark, sf_dir), "sliding", "2 hours", "1 hour")


@query("""WITH m AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 3 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM m) SELECT min(ts) AS start, max(ts) + INTERVAL 3 HOUR AS "end", user_id, count(*) AS n FROM s GROUP BY user_id, k""")
def win_session(spark, sf_dir):
    return S.windowed(_batch(spark, sf_dir), "session", "3 hours")


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_beats(spark, sf_dir):
    out = f"{shared_folder(spark)}/beats-{uuid.uuid4().hex}"
    S.beats_stream(S.event_stream(spark, sf_dir), out)
    return S.knowledge_after(spark, out)


@query("SELECT count(*) AS n FROM events")
def stream_dedup(spark, sf_dir):
    """Every message comes twice; one copy of each is kept."""
    e = S.event_stream(spark, sf_dir)
    twice = e.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    return S.run_to_table(S.first_copies(twice, "1 hour").select("event_id")).agg(F.count("*").alias("n"))


@query("SELECT user_id, ts AS silent_from, u AS until FROM (SELECT user_id, ts, lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS u FROM events) WHERE coalesce(u, (SELECT max(ts) FROM events)) > ts + INTERVAL 12 HOUR")
def stream_suspect(spark, sf_dir):
    return S.suspects(_batch(spark, sf_dir), "12 HOURS")


@query("SELECT user_id, ts AS silent_from, ts + INTERVAL 12 HOUR AS suspected_at FROM (SELECT user_id, ts, lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS u FROM events) WHERE coalesce(u, (SELECT max(ts) FROM events)) > ts + INTERVAL 12 HOUR")
def stream_timeouts(spark, sf_dir):
    """Suspicions by timers of a stateful stream; a peer that never comes back is among them."""
    return S.run_to_table(S.timeouts(S.event_stream(spark, sf_dir), 12 * 3600))


@query("SELECT a.event_id AS request, b.event_id AS answer, a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'click'")
def stream_join(spark, sf_dir):
    a, b = (S.event_stream(spark, sf_dir).filter(F.col("event_type") == t) for t in ("view", "click"))
    return S.run_to_table(S.replies(a, b, "1 HOUR", "2 hours"))
