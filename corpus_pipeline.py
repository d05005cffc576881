"""The training-text pipeline over ``documents``: quality, line dedup, near-dedup, decontamination, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and read again as the next
stage's docs.  All but the last return the columns of documents; a stage that changes texts sets n_chars anew.

* quality: documents that the classifier scores under 0.5 go.  It learns from ``labels`` (at most 6,000 rows) only.
* line_dedup: lines of 40 code points or more that 5 documents or more hold stay only in the largest doc_id.
* near_dedup: texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more form groups, and the
  smallest doc_id of a group stays.  SimHash links come first; what SimHash misses at 0.8 is found by exact blocking.
* decontaminate: documents with any 10-word window of a ``benchmark`` item go.
* pack: pieces of at most 4,096 ids with their places in sequences.

Null, empty and very long texts go through every stage like others (a null text is an empty one); rows with a null doc_id
keep their lines and are no near-duplicates; a decision is about a doc_id's text, so a doc_id's other rows stay, and rows
equal in doc_id and text stay or go together; an empty table gives an empty one; further columns are left out.

No SQL expresses the classifier, similarity groups or packing, so ORACLE_SQL is None; tests hold stages against brute force.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.llm import decontam, linear, linedup, packing, quality, simhash
from lexbridge.storage import Scratch, settle

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def _digest() -> Column:
    """Names a row's text, so that a decision is about a row and not about all rows that have its doc_id."""
    return F.md5(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("_digest")


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = quality.train(*linear.labelled_sample(docs, labels, "quality", F.lit(True), most_rows=6000))
    settle(spark)
    return quality.score_quality(docs.select(*COLUMNS), *model).where("score >= 0.5").select(*COLUMNS)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    kept = linedup.dedup_lines(docs.select(*COLUMNS), min_chars=40, min_docs=5)
    n_chars = F.when(F.col("n_dropped") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return kept.select("doc_id", "text", "lang", "source", n_chars.alias("n_chars"))


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    groups = simhash.similar_groups(docs.select("doc_id", "text", _digest()), shingle=5, similarity=0.8, carry="_digest")
    gone = groups.where("component_id <> doc_id").select("doc_id", F.col("carried").alias("_digest")).distinct()
    return docs.select(*COLUMNS, _digest()).join(gone, ["doc_id", "_digest"], "left_anti").select(*COLUMNS)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    found = decontam.contamination(docs.select("doc_id", "text", _digest()), spark.read.parquet(f"{sf_dir}/benchmark.parquet"), width=10, carry="_digest")
    gone = found.where("contaminated").select(F.col("carried").alias("_digest")).distinct()
    return docs.select(*COLUMNS, _digest()).join(gone, "_digest", "left_anti").select(*COLUMNS)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from lexbridge import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), capacity=4096, end_id=1)


STAGES = [
    ("quality", quality_stage),
    ("line_dedup", line_stage),
    ("near_dedup", near_stage),
    ("decontaminate", decontamination_stage),
    ("pack", packing_stage),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = scratch.table(stage(spark, docs, sf_dir), name)
        settle(spark)
    return docs
