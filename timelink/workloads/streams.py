"""Streaming queries, drained over the stored rows so that a batch is their oracle."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..operators import mask
from ..sources.tables import EVENTS, handed_over, table
from ..streaming import linkage as st
from .base import REG, SPEC, with_
from .encodings import _rates, encoded
from .linkage import _CHAIN, JOINED, MATCH, VEILED
from .encodings import SHARED


def _events(s, d, parts: int = 10):
    """The events as files of a stream in the order of time, and a folder for its state."""
    e = table(s, d, "events").repartitionByRange(parts, "ts").sortWithinPartitions("ts")
    held = handed_over(e.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props"), "events-stream")
    path = held.inputFiles()[0].rsplit("/", 1)[0]
    return s.readStream.schema(EVENTS).option("maxFilesPerTrigger", parts).parquet(path), f"{path}-{uuid.uuid4().hex}"


def _transitions(s, d):
    events, path = _events(s, d)
    t = st.drain(st.transitions(st.as_register(events)), path)
    return t.groupBy("attr", "changed").agg(F.count("*").alias("n"), F.sum("seconds").alias("seconds"))


def _plain_start(df):
    """The start without a time zone, as the table's stamps are."""
    return df.withColumn("start", F.col("start").cast("timestamp_ntz"))


def _tumbling(s, d):
    events, path = _events(s, d)
    return _plain_start(st.drain_latest(st.tumbling(events, late="40 days"), path, ["start", "event_type"]))


def _sliding(s, d):
    events, path = _events(s, d)
    return _plain_start(st.drain_latest(st.sliding(events, late="40 days"), path, ["start", "event_type"]))


def _sessions(s, d):
    events, path = _events(s, d)
    return _plain_start(st.drain_whole(st.sessions(events, late="0 seconds"), path))


def _dedupe(s, d):
    events, path = _events(s, d)
    twice = events.unionAll(events)
    return st.drain(st.deduplicated(twice, "40 days"), path).select("event_id", "user_id")


def _matches(s, d):
    """New records of owner 0 arrive as a stream and meet the stored encodings of owner 1."""
    r, plan, enc = encoded(s, d)
    veils = handed_over(mask.shared(_rates(r), plan, SPEC), "veils")
    arriving = handed_over(enc.where("owner = 0"), "arriving")
    path = arriving.inputFiles()[0].rsplit("/", 1)[0]
    new = s.readStream.schema(enc.schema).parquet(path)
    return st.drain(st.stored_matches(new, enc.where("owner = 1"), veils, SPEC), f"{path}-{uuid.uuid4().hex}")


def _intervals(s, d):
    a, path = _events(s, d)
    b, _ = _events(s, d)
    pairs = st.interval_pairs(a.where("event_type = 'click'"), b.where("event_type = 'purchase'"), "6 hours", "40 days")
    return st.drain(pairs, path)


QUERIES = {
    "stream_transition_counts": _transitions,
    "stream_tumbling": _tumbling,
    "stream_sliding": _sliding,
    "stream_session": _sessions,
    "stream_dedupe": _dedupe,
    "stream_static_matches": _matches,
    "stream_interval_pairs": _intervals,
}

_LONG = "lg AS (SELECT user_id AS entity, event_id, ts, 'event_type' AS attr, event_type AS value FROM events UNION ALL SELECT user_id, event_id, ts, 'k', CAST(CAST(json_extract_string(props, '$.k') AS INTEGER) AS VARCHAR) FROM events)"
SQL = {
    "stream_transition_counts": with_(_LONG, "tr AS (SELECT attr, CAST(floor(epoch(ts)) AS BIGINT) - lag(CAST(floor(epoch(ts)) AS BIGINT)) OVER w AS seconds, value IS DISTINCT FROM lag(value) OVER w AS changed FROM lg WINDOW w AS (PARTITION BY entity, attr ORDER BY ts, event_id))") + "SELECT attr, changed, count(*) AS n, CAST(sum(seconds) AS BIGINT) AS seconds FROM tr WHERE seconds IS NOT NULL GROUP BY 1, 2",
    "stream_tumbling": "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n, min(value) AS low FROM events GROUP BY 1, 2",
    "stream_sliding": "SELECT date_trunc('day', ts) - to_days(CAST(k AS INTEGER)) AS start, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2",
    "stream_session": "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g",
    "stream_dedupe": "SELECT DISTINCT event_id, user_id FROM events",
    "stream_static_matches": with_(*_CHAIN, *SHARED, JOINED, VEILED, MATCH) + "SELECT * FROM mt",
    "stream_interval_pairs": "SELECT a.user_id, a.event_id AS event_a, b.event_id AS event_b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR",
}
del REG
