"""The thin queries opN_<name> over whole tables, and their SQL where SQL can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _tokenizer(name: str) -> str:
    from lexbridge import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm.packing import pack

    return pack(_table(spark, sf_dir, "documents"), _tokenizer("word_bpe_49k.json"), capacity=4096, end_id=1)


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm.linedup import dedup_lines

    kept = dedup_lines(_table(spark, sf_dir, "documents").select("doc_id", "text"), min_chars=40, min_docs=5)
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals of two tokenizer versions after five commits: all documents load under both; toxic ones are deleted, then
    deleted again; documents of low quality are revised to the source ``revised``; and the first batch is sent again."""
    from lexbridge.llm.tokencounts import TokenLedger, by_tokenizer, counted
    from lexbridge.storage import Scratch

    scratch = Scratch(spark, "counts")
    names = ["word_bpe_49k", "byte_bpe_50k"]
    docs = scratch.table(counted(_table(spark, sf_dir, "documents"), {n: _tokenizer(f"{n}.json") for n in names}), "documents")
    marks = _table(spark, sf_dir, "labels").where("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").alias("toxic"), F.min("quality").alias("quality"))
    gone = marks.where("toxic = 1").select("doc_id")
    poor = docs.join(marks.where("quality = 0 and coalesce(toxic, 0) <> 1").select("doc_id"), "doc_id", "left_semi")
    ledger = TokenLedger(spark, scratch.path("ledger"))
    ledger.commit("load", by_tokenizer(docs, names))
    ledger.commit("toxic", deletes=gone)
    ledger.commit("toxic again", deletes=gone)
    ledger.commit("poor", by_tokenizer(poor.withColumn("source", F.lit("revised")), names))
    ledger.commit("load", by_tokenizer(docs, names))
    return ledger.totals()


def op4_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm.html import extract

    return extract(_table(spark, sf_dir, "pages"))


def op9_token_binary(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm.huffman import read_ids, write_ids
    from lexbridge.storage import Scratch

    path = Scratch(spark, "token-files").path("corpus")
    write_ids(_table(spark, sf_dir, "documents"), path, _tokenizer("byte_bpe_50k.json"), end_id=2)
    return read_ids(spark, path, with_ids=False)


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm import linear, toxicity

    docs, labels = _table(spark, sf_dir, "documents").select("doc_id", "text"), _table(spark, sf_dir, "labels")
    model = toxicity.train(*linear.labelled_sample(docs, labels, "toxic", linear.fold("_id", 3) != 1, most_rows=4000))
    return _verdicts(toxicity.score_toxicity(docs, *model), linear.fold("doc_id", 3) == 1)


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm import linear, quality

    docs, labels = _table(spark, sf_dir, "documents").select("doc_id", "text"), _table(spark, sf_dir, "labels")
    model = quality.train(*linear.labelled_sample(docs, labels, "quality", linear.fold("_id", 4) != 2, most_rows=6000))
    return _verdicts(quality.score_quality(docs, *model), linear.fold("doc_id", 4) == 2)


def _verdicts(scored: DataFrame, held_out) -> DataFrame:
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op6_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm.embeddings import near_vectors

    return near_vectors(_table(spark, sf_dir, "embeddings"), threshold=0.93)


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm.simhash import near_duplicates

    found = near_duplicates(_table(spark, sf_dir, "documents"), shingle=3, radius=2)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lexbridge.llm.decontam import contamination

    found = contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"), width=10)
    digest = F.sha2(F.array_join("items", ",").cast("binary"), 256)
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), digest.alias("items_sha256"), "contaminated")


_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP2_SQL = f"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS n
  FROM documents),
keyed AS (SELECT *, {_LOWER.format("trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13))")} AS key FROM lines),
common AS (SELECT key, max(doc_id) AS keeper FROM keyed WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
marked AS (SELECT k.doc_id, k.line, k.n, c.key IS NOT NULL AND k.doc_id <> c.keeper AS gone FROM keyed k LEFT JOIN common c ON k.key = c.key)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY n) FILTER (NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id"""

_WORDS = "regexp_extract_all(" + _LOWER.format("coalesce(text, '')") + r", '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

OP10_SQL = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_WORDS} AS w FROM documents),
i AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS} AS w FROM benchmark),
win AS (
  SELECT DISTINCT item, least(len(w), 10) AS k, array_to_string(w[s : s + least(len(w), 10) - 1], ' ') AS phrase
  FROM (SELECT item, w, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS s FROM i WHERE len(w) > 0)),
ks AS (SELECT DISTINCT k FROM win),
dw AS (SELECT r, p, k, array_to_string(w[p : p + k - 1], ' ') AS phrase
  FROM (SELECT r, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM d, ks WHERE len(w) >= k)),
hit AS (SELECT dw.r, dw.p, dw.k, win.item FROM dw JOIN win ON dw.k = win.k AND dw.phrase = win.phrase),
cover AS (SELECT r, count(DISTINCT q) AS n_hit FROM (SELECT r, unnest(range(p, p + k)) AS q FROM hit) GROUP BY r),
named AS (SELECT r, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT r, item FROM hit) GROUP BY r)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(c.n_hit, 0) AS n_hit, coalesce(n.n_items, 0) AS n_items,
  sha256(coalesce(n.items, '')) AS items_sha256, c.r IS NOT NULL AS contaminated
FROM d LEFT JOIN cover c ON d.r = c.r LEFT JOIN named n ON d.r = n.r"""

QUERIES = {f.__name__: f for f in (op1_best_fit_packing, op2_line_dedup, op3_token_counts, op4_html_text, op5_toxicity, op6_embedding_near_dedup, op7_quality, op8_simhash, op9_token_binary, op10_decontamination)}
ORACLES: dict[str, str] = {"op2_line_dedup": OP2_SQL, "op10_decontamination": OP10_SQL}
