"""Joining rows with one name per key where some keys may hold a third of all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PARTS = 1000


def join_names(rows: DataFrame, names: DataFrame, on: list[str], parts: int = PARTS) -> DataFrame:
    """``rows`` left-joined with ``names``, which has each key of ``on`` once at most.  Both are tables read twice.

    A key that holds more than a ``parts``-th of the rows is hot.  There are at most ``parts`` hot keys, however large
    the table, so their names are broadcast and their rows stay where they are; all other keys are joined by shuffle,
    and none of these brings more than a ``parts``-th of the rows to a task.  Rows with a null key get null names.
    """
    sizes = rows.groupBy(*on).agg(F.count("*").alias("_size"))
    total = rows.count()
    hot = sizes.where(F.col("_size") > max(100, total // parts)).where(" and ".join(f"`{c}` is not null" for c in on)).select(*on).collect()
    if not hot:
        return rows.join(names, on, "left")
    listed = F.broadcast(rows.sparkSession.createDataFrame(hot, rows.select(*on).schema))
    few = rows.join(listed, on, "left_semi").join(F.broadcast(names.join(listed, on, "left_semi")), on, "left")
    return few.unionByName(rows.join(listed, on, "left_anti").join(names, on, "left"))
