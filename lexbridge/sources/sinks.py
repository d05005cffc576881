"""Writing results: partitioned Parquet, bucketed tables, and text reports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def by_pair(df: DataFrame, path: str) -> None:
    """Parquet, one folder a language pair, so that one pair's readers prune the others."""
    df.repartition("pair_id").write.mode("overwrite").partitionBy("pair_id").parquet(path)


def bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table whose joins on ``key`` need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def phrase_table_text(df: DataFrame, path: str) -> None:
    """Phrase pairs in the usual text form: source ||| target ||| scores."""
    scores = F.concat_ws(" ", F.transform(F.array_sort(F.map_entries("feats")), lambda x: F.format_string("%s=%.6f", x["key"], x["value"])))
    df.select(F.concat_ws(" ||| ", F.concat_ws(" ", "f"), F.concat_ws(" ", "e"), scores).alias("value")).write.mode("overwrite").text(path)


def report(df: DataFrame, path: str, kind: str = "json") -> None:
    writer = df.coalesce(1).write.mode("overwrite")
    writer.json(path) if kind == "json" else writer.csv(path, header=True)
