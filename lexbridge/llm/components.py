"""Connected components of an edge table by alternating star contraction.

Each round joins every node's larger neighbours to its smallest one (large star), then its smaller neighbours to the
smallest (small star); both are a grouped minimum and a join, and groups combine before the shuffle.  The edges of a
finished table form stars around each component's smallest node.  Rounds are written to the shared folder, so that
plans stay short; only their row counts and a checksum reach the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexbridge.storage import Scratch


def components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, component) for every node of ``edges`` (a, b); a component is named by its smallest node."""
    now = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    now, mark, turn = scratch.table(now, "edges0"), None, 0
    while True:
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        if seen[0] == 0 or tuple(seen) == mark:
            break
        mark, turn = tuple(seen), turn + 1
        large = _large(now)
        now, old = scratch.table(_small(large), f"edges{turn}"), f"edges{turn - 1}"
        scratch.drop(old)
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())


def _large(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    joined = both.where("b > a").join(least, "a")
    return joined.select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    joined = edges.join(least, "a")
    return joined.select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b")).distinct()
