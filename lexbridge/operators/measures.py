"""Summaries of experiment results."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def summary(results: DataFrame, baseline: str, method: str) -> DataFrame:
    """Means of two accuracy columns over language pairs, and the relative gain."""
    out = results.agg(F.avg(baseline).alias("baseline"), F.avg(method).alias("method"))
    return out.withColumn("gain", F.col("method") / F.col("baseline") - 1)


def deltas(results: DataFrame, first: str) -> DataFrame:
    """(pair_id, system, k, bleu, diff): each system against the one named ``first``."""
    base = F.max(F.when(F.col("system") == first, F.col("bleu"))).over(Window.partitionBy("pair_id"))
    return results.withColumn("diff", F.round(F.col("bleu") - base, 4))


def additivity(results: DataFrame, first: str, one: str, two: str, both: str, k: int = 1) -> DataFrame:
    """(pair_id, apart, together): the sum of two single gains beside the gain of both."""
    gain = deltas(results, first)
    pick = lambda name, k: F.max(F.when((F.col("system") == name) & (F.col("k") == k), F.col("diff")))
    return gain.groupBy("pair_id").agg(F.round(pick(one, 0) + pick(two, k), 4).alias("apart"), F.round(pick(both, k), 4).alias("together"))
