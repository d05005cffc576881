"""Streams drained once and held against the SQL of their batch twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.plans import sqltext as Q
from lexbridge.plans.book import Book
from lexbridge.sources.tables import table
from lexbridge.storage import Scratch
from lexbridge.streaming import arrivals as A

_book = Book()
QUERIES, ORACLES = _book.queries, _book.oracles
_FETCH = "fetched AS (SELECT ts, event_id, user_id, event_type, event_id % (SELECT count(*) FROM documents) AS doc_id FROM events)"
_WORDS = f"dw AS (SELECT doc_id, word, count(*) AS c FROM (SELECT doc_id, unnest({Q.words('text')}) AS word FROM documents WHERE lang = 'fr') GROUP BY ALL)"


def _stream(s: SparkSession, d: str, late: str = "2 days") -> DataFrame:
    return A.arrivals(s, d, table(s, d, "documents", "doc_id").count(), late)


def _words(s: SparkSession, d: str) -> DataFrame:
    return A.document_words(table(s, d, "documents", "doc_id", "lang", "text").where("lang = 'fr'"))


@_book.add("r_daily", f"WITH {_FETCH}, {_WORDS} SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, word, CAST(sum(c) AS BIGINT) AS n FROM fetched JOIN dw USING (doc_id) GROUP BY ALL")
def r_daily(s: SparkSession, d: str) -> DataFrame:
    return A.run_once(A.daily(_stream(s, d), _words(s, d))).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "word", "n")


@_book.add("r_sliding", f"WITH {_FETCH} SELECT strftime(date_trunc('day', ts) - to_days(CAST(k AS INT)), '%Y-%m-%d') AS day, count(*) AS n FROM fetched, range(3) AS r(k) GROUP BY 1")
def r_sliding(s: SparkSession, d: str) -> DataFrame:
    out = _stream(s, d).groupBy(F.window("ts", "3 days", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return A.run_once(out).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n")


@_book.add("r_sessions", "WITH o AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS b FROM events), g AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM g GROUP BY user_id, k")
def r_sessions(s: SparkSession, d: str) -> DataFrame:
    return A.run_once(A.sessions(_stream(s, d))).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@_book.add("r_first_fetch", f"WITH {_FETCH} SELECT DISTINCT doc_id, event_type FROM fetched")
def r_first_fetch(s: SparkSession, d: str) -> DataFrame:
    return A.run_once(A.first_fetches(_stream(s, d, "60 days")), "append").select("doc_id", "event_type")


@_book.add("r_unknown_rate", f"WITH {_FETCH}, {_WORDS}, lex AS (SELECT DISTINCT word FROM dw WHERE doc_id % 2 = 0) SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, CAST(sum(c) AS BIGINT) AS n, CAST(sum(CASE WHEN l.word IS NULL THEN c ELSE 0 END) AS BIGINT) AS oov FROM fetched JOIN dw USING (doc_id) LEFT JOIN lex l ON dw.word = l.word GROUP BY 1")
def r_unknown_rate(s: SparkSession, d: str) -> DataFrame:
    words = _words(s, d)
    return A.run_once(A.unknown_rate(_stream(s, d), words, words.where("doc_id % 2 = 0"))).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n", "oov")


@_book.add("r_click_purchase", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def r_click_purchase(s: SparkSession, d: str) -> DataFrame:
    return A.run_once(A.click_to_purchase(_stream(s, d)), "append")


@_book.add("r_state_totals", f"WITH {_FETCH} SELECT doc_id, count(*) AS total FROM fetched GROUP BY doc_id")
def r_state_totals(s: SparkSession, d: str) -> DataFrame:
    out = A.run_once(A.totals_with_bursts(_stream(s, d)), "update")
    return out.groupBy("doc_id").agg(F.max("total").alias("total"))


@_book.add("r_upsert", f"WITH {_FETCH} SELECT doc_id, count(*) AS n FROM fetched GROUP BY doc_id")
def r_upsert(s: SparkSession, d: str) -> DataFrame:
    path = Scratch(s, "upsert").path("table")
    A.upsert(_stream(s, d).groupBy("doc_id").agg(F.count("*").alias("n")), path, ["doc_id"])
    return A.latest(s, path, ["doc_id"])


@_book.add("r_score", f"WITH {_FETCH} SELECT f.event_id, round(0.25 + 0.5 * l.quality - 0.125 * l.toxic, 6)::DOUBLE AS score FROM fetched f JOIN labels l USING (doc_id)")
def r_score(s: SparkSession, d: str) -> DataFrame:
    """Arrivals scored by a frozen linear model on static features."""
    scored = _stream(s, d).join(table(s, d, "labels"), "doc_id").select("event_id", F.round(0.25 + 0.5 * F.col("quality") - 0.125 * F.col("toxic"), 6).alias("score"))
    return A.run_once(scored, "append")


_LATE = "late AS (SELECT date_trunc('day', ts) AS day, event_id % 10 = 0 AND date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 2 DAY FROM events WHERE event_id % 10 BETWEEN 1 AND 8) AS late FROM events)"


@_book.add("r_late", f"WITH {_LATE} SELECT strftime(day, '%Y-%m-%d') AS day, CAST(sum(CASE WHEN late THEN 0 ELSE 1 END) AS BIGINT) AS in_time, CAST(sum(CASE WHEN late THEN 1 ELSE 0 END) AS BIGINT) AS late FROM late GROUP BY day")
def r_late(s: SparkSession, d: str) -> DataFrame:
    """Events of each day that were counted, and those that came after the watermark had closed their day.

    A tenth of the events is held back and arrives as the last file; a batch judges lateness by the watermark that the
    batch before it started with, so the rest comes in two files.
    """
    root = Scratch(s, "late").path("in")
    events = table(s, d, "events", "ts", "event_id")
    for rows in ("event_id % 10 between 1 and 8", "event_id % 10 = 9", "event_id % 10 = 0"):
        events.where(rows).coalesce(1).write.mode("append").parquet(root)  # a file a batch, in order of its time
    stream = s.readStream.schema("ts timestamp_ntz, event_id long").option("maxFilesPerTrigger", 1).parquet(root)
    counted, _ = A.daily_in_time(stream.select(F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", "2 days"), root + "-checkpoint")
    every = events.groupBy(F.date_trunc("day", F.col("ts").cast("timestamp")).alias("start")).agg(F.count("*").alias("all"))
    both = every.join(counted, "start", "left").withColumn("in_time", F.coalesce("n", F.lit(0)))
    return both.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "in_time", (F.col("all") - F.col("in_time")).alias("late"))
