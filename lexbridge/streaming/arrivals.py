"""The crawl as it arrives: event-time windows, late data, state, joins and idempotent upserts.

Every function maps a streaming DataFrame to a streaming DataFrame; ``run_once`` drains the available input into a
table, so that a stream can be held against its batch twin.
"""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.functions.text import tokens
from lexbridge.storage import Scratch

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def arrivals(spark: SparkSession, sf_dir: str, n_docs: int, late: str = "2 days") -> DataFrame:
    """(ts, event_id, user_id, event_type, doc_id): events as a file stream, each fetching one document."""
    stream = spark.readStream.schema(EVENTS).parquet(f"{sf_dir}/events.parquet*")
    return stream.select(F.col("ts").cast("timestamp").alias("ts"), "event_id", "user_id", "event_type", (F.col("event_id") % n_docs).alias("doc_id")).withWatermark("ts", late)


def run_once(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Drain a stream into a table in the shared folder and return it; the driver holds no rows.

    Each batch goes under its number, so a replay replaces it.  A batch of complete mode holds the whole result so far,
    so the last one stands for all; other modes add their batches.
    """
    spark = stream.sparkSession
    scratch, seen = Scratch(spark, "stream"), []

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(scratch.path(f"batch-{number}"))
        seen.append(f"batch-{number}")

    stream.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", scratch.path("checkpoint")).trigger(availableNow=True).start().awaitTermination()
    names = list(dict.fromkeys(seen))
    if not names:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*map(scratch.path, names[-1:] if mode == "complete" else names))


def daily(stream: DataFrame, words: DataFrame, length: str = "1 day", slide: str | None = None) -> DataFrame:
    """Counts per window and word: live temporal signatures.  ``words`` is static (doc_id, word, c)."""
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.join(words, "doc_id").groupBy(window.alias("w"), "word").agg(F.sum("c").alias("n")).select(F.col("w.start").alias("start"), "word", "n")


def sessions(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return stream.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def first_fetches(stream: DataFrame) -> DataFrame:
    """One row a document and fetch type within the watermark."""
    return stream.dropDuplicatesWithinWatermark(["doc_id", "event_type"])


def unknown_rate(stream: DataFrame, words: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Share of arriving words that a static lexicon (word) lacks, per day."""
    marked = words.join(lexicon.select("word").distinct().withColumn("known", F.lit(1)), "word", "left").groupBy("doc_id").agg(F.sum("c").alias("all"), F.sum(F.when(F.col("known").isNull(), F.col("c")).otherwise(0)).alias("oov"))
    return stream.join(marked, "doc_id").groupBy(F.window("ts", "1 day").alias("w")).agg(F.sum("all").alias("n"), F.sum("oov").alias("oov")).select(F.col("w.start").alias("start"), "n", "oov")


def click_to_purchase(stream: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: clicks with the same user's purchases at most ``within`` later."""
    a = stream.where("event_type = 'click'").select(F.col("ts").alias("t1"), F.col("user_id").alias("u1"), F.col("event_id").alias("click"))
    b = stream.where("event_type = 'purchase'").select(F.col("ts").alias("t2"), F.col("user_id").alias("u2"), F.col("event_id").alias("purchase"))
    return a.join(b, F.expr(f"u1 = u2 and t2 >= t1 and t2 <= t1 + interval {within}")).select("click", "purchase")


def totals_with_bursts(stream: DataFrame) -> DataFrame:
    """Custom state: each document's running total and its largest count in one batch."""

    def update(key, frames, state):
        total, burst = state.get if state.exists else (0, 0)
        n = sum(len(f) for f in frames)
        total, burst = total + n, max(burst, n)
        state.update((total, burst))
        yield pd.DataFrame({"doc_id": [key[0]], "total": [total], "burst": [burst]})

    schema = "doc_id long, total long, burst long"
    return stream.groupBy("doc_id").applyInPandasWithState(update, schema, "total long, burst long", "update", "NoTimeout")


def upsert(stream: DataFrame, path: str, key: list[str]) -> None:
    """Write each batch under its number; replays replace it, and ``latest`` reads the last row of each key."""

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{path}/batch={number}")

    stream.writeStream.foreachBatch(put).outputMode("update").option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start().awaitTermination()


def latest(spark: SparkSession, path: str, key: list[str]) -> DataFrame:
    rows = spark.read.parquet(path)
    value = F.struct("batch", *[c for c in rows.columns if c not in ("batch", *key)])
    return rows.groupBy(*key).agg(F.max(value).alias("v")).select(*key, "v.*").drop("batch")


def document_words(docs: DataFrame) -> DataFrame:
    """Static (doc_id, word, c) that streams join."""
    return docs.select("doc_id", F.explode(tokens(F.col("text"))).alias("word")).groupBy("doc_id", "word").agg(F.count("*").alias("c"))


def daily_in_time(stream: DataFrame, checkpoint: str) -> tuple[DataFrame, int]:
    """Counts a day (start, n) of a stream without the rows that come after their day is closed, and how many of those
    partial rows the state operators dropped.

    Update mode is what drops late rows; complete mode keeps every day open.  The last row of a day holds its count.
    """
    name = f"lb_{uuid.uuid4().hex}"  # in memory: the rows are days
    counted = stream.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    query = counted.writeStream.format("memory").queryName(name).outputMode("update").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    dropped = sum(s["numRowsDroppedByWatermark"] for p in query.recentProgress for s in p["stateOperators"])
    return stream.sparkSession.table(name).groupBy("start").agg(F.max("n").alias("n")), dropped
