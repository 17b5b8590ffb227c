"""Stream queries over the events and documents tables, run to the end of what is there."""

from __future__ import annotations

from pyspark.sql import functions as F

from textrel.functions import weights
from textrel.operators.rank import top_r
from textrel.queries.sqlgen import query, rel, sims, top, vec, tf
from textrel.scratch import Scratch
from textrel.session import ship
from textrel.sources import relations as R
from textrel.streaming import streams as S

_DOCUMENTS = "doc_id long, text string, lang string, source string, n_chars long"


def _stream_count(spark, d):
    return S.drain(S.count_by(S.events(ship(spark), d), "event_type"), "complete")


def _windowed(size, slide=None):
    def run(spark, d):
        out = S.drain(S.windowed(S.events(ship(spark), d), size, slide), "complete")
        return out.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")

    return run


def _sessions(spark, d):
    out = S.drain(S.sessions(S.events(ship(spark), d), "2 hours"), "complete")
    return out.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "user_id", "n")


def _soft_select(spark, d):
    """Stream the documents against benchmark passages under the documents' frozen weights."""
    column = R.stories(ship(spark), d)
    snapshot = weights.doc_freq(weights.term_freq(column), column).select("term", "inverse")
    scratch = Scratch(spark, "soft-select")
    snapshot = scratch.table(snapshot, "snapshot")
    queries = scratch.table(weights.unit_vectors(R.passages(spark, d)), "queries")
    stream = S.table_stream(spark, d, "documents", _DOCUMENTS).select(F.col("doc_id").alias("id"), "text")
    put = lambda best, n: best.write.mode("overwrite").parquet(f"{scratch.path('best')}/batch={n}")
    S.soft_select(stream, queries, snapshot, 20, put, scratch.path("log")).awaitTermination()
    best = spark.read.schema("l long, r long, score double").parquet(f"{scratch.path('best')}/batch=*")
    return top_r(best, 20, ["l", "r"]).select("l", "r", F.round("score", 6).alias("score"))  # of all batches


def _late(spark, d):
    out = S.drain(S.late_counts(S.events(ship(spark), d), "1 day", "1 day"))
    return out.agg(F.count("*").alias("windows"), F.sum("n").cast("long").alias("n"))


def _doc_freq(spark, d):
    """Document frequencies kept up over a stream of documents."""
    stream = S.table_stream(ship(spark), d, "documents", _DOCUMENTS).select(F.col("doc_id").alias("id"), "text")
    return S.drain(S.running_doc_freq(stream), "complete")


def _dedup(spark, d):
    return S.drain(S.deduplicated(S.events(ship(spark), d).select("event_id", "ts"), "1 day", "event_id")).select("event_id")


def _interval(spark, d):
    e = S.events(ship(spark), d)
    return S.drain(S.interval_join(e, e, "1 hour", "30 MINUTES")).where("a <> b")


_START = "strftime(time_bucket(INTERVAL '{0}', ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d %H:%M:%S')"
QUERIES = {
    "stream_count": _stream_count,
    "stream_tumbling": _windowed("1 hour"),
    "stream_sliding": _windowed("2 hours", "1 hour"),
    "stream_session": _sessions,
    "stream_soft_select": _soft_select,
    "stream_watermark": _late,
    "stream_dedup": _dedup,
    "stream_doc_freq": _doc_freq,
    "stream_interval_join": _interval,
}
ORACLES = {
    "stream_count": "SELECT event_type, count(*) AS n FROM events GROUP BY event_type",
    "stream_tumbling": f"SELECT {_START.format('1 hour')} AS start, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": "SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL '1 hour', ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL '1 hour', ts, TIMESTAMP '1970-01-01') - INTERVAL 1 HOUR]) AS s FROM events) GROUP BY ALL",
    "stream_session": "SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 7200000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g",
    "stream_soft_select": query(rel("passages"), vec("passages"), rel("stories"), vec("stories"), sims("pairs", "passages", "stories"), last=top("pairs", 20).replace(", rank FROM", " FROM", 1)),
    "stream_dedup": "SELECT DISTINCT event_id FROM events",
    "stream_watermark": "SELECT count(*) AS windows, CAST(sum(n) AS BIGINT) AS n FROM (SELECT date_trunc('day', ts) AS day, count(*) AS n FROM events GROUP BY 1) WHERE day + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 DAY FROM events)",
    "stream_interval_join": "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE WHERE a.event_id <> b.event_id",
    "stream_doc_freq": query(rel("stories"), tf("stories"), last="SELECT term, count(*) AS df FROM stories_tf GROUP BY term"),
}
