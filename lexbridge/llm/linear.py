"""What the two text classifiers share: the labelled sample, and scoring in Arrow batches.

Defined results: null and empty texts are empty texts; rows with a null doc_id are scored and never learnt from; of a
doc_id's repeated rows one text is learnt from and all are scored; without labels the sample is empty; an empty table
has no scores; other columns pass through, but one named score is replaced.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexbridge.storage import small_batches

THRESHOLD = 0.7


def fold(id_column: str, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``; null ids are in fold 0."""
    return F.coalesce(F.crc32(F.col(id_column).cast("string").cast("binary")) % parts, F.lit(0))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, allowed: Column, most_rows: int) -> tuple[list[str], np.ndarray]:
    """Texts and labels of at most ``most_rows`` labelled documents, half of them of each label where there are enough.

    ``allowed`` is a condition on ``_id``.  Rows are chosen by a hash of the id, so the sample doesn't depend on order.
    Documents with contradicting labels, and labels other than 0 and 1, are left out.
    """
    marks = labels.select(F.col("doc_id").cast("long").alias("_id"), F.col(label).alias("_y")).where("_id is not null and _y in (0, 1)").where(allowed)
    marks = marks.groupBy("_id").agg(F.min("_y").alias("_y"), F.max("_y").alias("_z")).where("_y = _z").select("_id", "_y")
    chosen = None
    for y in (0, 1):
        part = marks.where(F.col("_y") == y).orderBy(F.xxhash64("_id"), "_id").limit(most_rows // 2)
        chosen = part if chosen is None else chosen.unionByName(part)
    texts = docs.select(F.col("doc_id").cast("long").alias("_id"), F.col("text").cast("string").alias("_text"))
    rows = texts.join(F.broadcast(chosen), "_id").groupBy("_id").agg(F.min("_y").alias("_y"), F.min("_text").alias("_text")).orderBy(F.xxhash64("_id"), "_id").collect()  # at most most_rows
    return [r["_text"] or "" for r in rows], np.array([r["_y"] for r in rows], np.float64)


def scored(docs: DataFrame, scorer: Callable[[], Callable[[list[str]], np.ndarray]]) -> DataFrame:
    """``docs`` with a column score, in place of one that it may have.  ``scorer()`` is called once a task and gives a
    function of whole texts; null texts are empty ones."""
    small_batches(docs.sparkSession)
    own = [c for c in docs.columns if c != "score"]
    docs = docs.select(*own)
    at = own.index("text")

    def run(batches):
        score = scorer()
        for batch in batches:
            texts = [t or "" for t in batch.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score(texts), pa.float64())], [*own, "score"])

    return docs.mapInArrow(run, ", ".join(f"`{n}` {t}" for n, t in docs.dtypes) + ", score double")


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -35, 35)))
