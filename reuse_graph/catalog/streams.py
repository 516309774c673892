"""Streaming queries: each runs a file stream to its end; the SQL twin is the batch result."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import words as W
from ..sources.corpus import table
from ..streaming import collect as Z

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


@query("SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf):
    return Z.run_to_end(Z.window_counts(Z.stream_table(spark, sf, "events"), "1 day"), "complete", "tumbling")


@query("SELECT d - to_days(k) AS start, event_type, count(*) AS n FROM (SELECT date_trunc('day', ts) AS d, event_type, unnest([0, 1]) AS k FROM events) GROUP BY ALL")
def stream_sliding(spark, sf):
    return Z.run_to_end(Z.window_counts(Z.stream_table(spark, sf, "events"), "2 days", "1 day"), "complete", "sliding")


@query("SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT *, sum(brk) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS brk FROM events)) GROUP BY user_id, s")
def stream_session(spark, sf):
    return Z.run_to_end(Z.session_counts(Z.stream_table(spark, sf, "events"), "12 hours"), "complete", "session")


@query("SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup(spark, sf):
    rows = Z.deduplicated(Z.stream_table(spark, sf, "events"), ["user_id", "event_type"])
    return Z.run_to_end(rows.select("user_id", "event_type"), "append", "dedup")


@query("SELECT event_type, user_id, min(event_id) AS seen FROM events GROUP BY ALL")
def stream_first_sighting(spark, sf):
    out = Z.run_to_end(Z.first_sightings(Z.stream_table(spark, sf, "events"), "event_type", "user_id", "event_id"), "update", "sighting")
    return out.groupBy("event_type", "user_id").agg(F.min("seen").alias("seen"))


@query("SELECT event_id, user_id, source FROM events JOIN documents ON event_id = doc_id")
def stream_static_join(spark, sf):
    known = table(spark, sf, "documents").select(F.col("doc_id").alias("event_id"), "source")
    return Z.run_to_end(Z.with_static(Z.stream_table(spark, sf, "events"), known, "event_id").select("event_id", "user_id", "source"), "append", "static")


@query("SELECT a.user_id, a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR")
def stream_stream_pairs(spark, sf):
    ev = lambda: Z.stream_table(spark, sf, "events")
    return Z.run_to_end(Z.later_sightings(ev(), ev(), "user_id", "2 HOURS"), "append", "pairs")


@query("SELECT true AS rows_came, true AS values_rise")
def stream_rate(spark, sf):
    """The rate source for two seconds: its rows come, and their values count up without gaps."""
    out = Z.run_for(spark.readStream.format("rate").option("rowsPerSecond", 50).load(), 6, "rate")
    return out.agg((F.count(F.lit(1)) > 0).alias("rows_came"), (F.max("value") + 1 == F.count(F.lit(1))).alias("values_rise"))


@query("SELECT marker_id, count(*) AS sightings FROM (SELECT DISTINCT b.item_id AS marker_id, d.doc_id FROM benchmark b JOIN documents d ON contains(' ' || array_to_string(list_filter(regexp_split_to_array(d.text, '[ \t\r\n]+'), lambda w: w <> ''), ' ') || ' ', ' ' || array_to_string(list_filter(regexp_split_to_array(b.text, '[ \t\r\n]+'), lambda w: w <> '')[1:16], ' ') || ' ') WHERE len(list_filter(regexp_split_to_array(b.text, '[ \t\r\n]+'), lambda w: w <> '')) >= 16) GROUP BY marker_id")
def stream_static_markers(spark, sf):
    """A stream of documents meets a table of known markers, here the first words of the benchmark's passages."""
    known = table(spark, sf, "benchmark").select(F.col("item_id").alias("marker_id"), W.tokenize(F.col("text")).alias("words"))
    out = Z.run_to_end(Z.marker_sightings(Z.stream_table(spark, sf, "documents"), known, 16), "append", "markers")
    return out.distinct().groupBy("marker_id").agg(F.count(F.lit(1)).alias("sightings"))
