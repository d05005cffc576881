"""The natural languages of ``documents`` beside English: real accents and skew, linked by source; and vector search by hashing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.functions.text import tokens
from lexbridge.operators import signals as S
from lexbridge.operators import vectors as V
from lexbridge.plans import sqltext as Q
from lexbridge.plans.book import Book
from lexbridge.sources.tables import table

_book = Book()
QUERIES, ORACLES = _book.queries, _book.oracles

_NATURAL = f"""tok AS (SELECT lang, source AS key, word, count(*) AS c FROM (SELECT lang, source, unnest({Q.words('text')}) AS word FROM documents) GROUP BY ALL),
voc AS (SELECT lang, word, CAST(sum(c) AS BIGINT) AS n FROM tok GROUP BY ALL),
nat AS (SELECT f.lang || '-en' AS pair_id, f.word FROM voc f JOIN voc e ON f.word = e.word AND e.lang = 'en' AND e.n >= 5 WHERE f.lang <> 'en' AND f.n >= 3)"""


def _counts(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    tok = table(spark, sf, "documents", "lang", "source", "text").select("lang", F.col("source").alias("key"), F.explode(tokens(F.col("text"))).alias("word")).groupBy("lang", "key", "word").agg(F.count("*").alias("c"))
    voc = tok.groupBy("lang", "word").agg(F.sum("c").alias("n"))
    english = voc.where("lang = 'en' and n >= 5").select("word")
    nat = voc.where("lang <> 'en' and n >= 3").join(english, "word", "left_semi").select(F.concat("lang", F.lit("-en")).alias("pair_id"), "word")
    return tok, voc, nat


@_book.add("c_natural_dictionary", f"WITH {_NATURAL} SELECT pair_id, word FROM nat")
def c_natural_dictionary(spark: SparkSession, sf: str) -> DataFrame:
    return _counts(spark, sf)[2]


_TOPIC = """f AS (SELECT pair_id, t.word, key, CAST(c AS DOUBLE) AS c FROM nat JOIN tok t ON nat.word = t.word AND nat.pair_id = t.lang || '-en'),
e AS (SELECT t.word, key, CAST(c AS DOUBLE) AS c FROM tok t JOIN voc v ON t.word = v.word AND v.lang = 'en' AND v.n >= 5 WHERE t.lang = 'en'),
uf AS (SELECT *, c / sqrt(sum(c * c) OVER (PARTITION BY pair_id, word)) AS u FROM f), ue AS (SELECT *, c / sqrt(sum(c * c) OVER (PARTITION BY word)) AS u FROM e),
cs AS (SELECT pair_id, uf.word AS f, ue.word AS e, round(sum(uf.u * ue.u), 6) AS score FROM uf JOIN ue ON uf.key = ue.key GROUP BY ALL)"""


@_book.add("s_topic_natural", f"WITH {_NATURAL}, {_TOPIC} SELECT pair_id, f, e, score FROM cs QUALIFY rank() OVER (PARTITION BY pair_id, f ORDER BY score DESC) <= 10")
def s_topic_natural(spark: SparkSession, sf: str) -> DataFrame:
    tok, voc, nat = _counts(spark, sf)
    counted = tok.select(F.concat("lang", F.lit("-en")).alias("pair_id"), "word", "key", F.col("c").cast("double").alias("c"))
    f = S._unit(counted.join(nat, ["pair_id", "word"], "left_semi"))
    english = voc.where("lang = 'en' and n >= 5").select("word")
    e = tok.where("lang = 'en'").join(english, "word", "left_semi").select(F.explode(F.array(*[F.lit(f"{x}-en") for x in ("fr", "de", "es")])).alias("pair_id"), "word", "key", F.col("c").cast("double").alias("c"))
    return S.top_lists(S.sparse_cosine(f, S._unit(e)), 1, 10).select("pair_id", "f", "e", "score")


@_book.add("o_vector_lsh")
def o_vector_lsh(spark: SparkSession, sf: str) -> DataFrame:
    """Recall of bucketed random projections against exact neighbours: (n, found, recall)."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    raw = table(spark, sf, "embeddings", "vec_id", "embedding").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"))
    norm = F.sqrt(F.aggregate("vec", F.lit(0.0), lambda a, x: a + x * x))
    units = raw.withColumn("vec", F.transform("vec", lambda x: x / norm)).withColumn("x", array_to_vector("vec"))
    exact = V.nearest(raw.where("id % 100 = 0").withColumnRenamed("id", "q"), raw, 5).select("q", "id")
    model = BucketedRandomProjectionLSH(inputCol="x", outputCol="h", bucketLength=1.0, numHashTables=6, seed=5).fit(units)
    near = model.approxSimilarityJoin(units.where("id % 100 = 0").select("id", "x"), units.select("id", "x"), 2.0, "d")
    found = near.select(F.col("datasetA.id").alias("q"), F.col("datasetB.id").alias("id")).distinct().withColumn("hit", F.lit(1))
    return exact.join(found, ["q", "id"], "left").agg(F.count("*").alias("n"), F.count("hit").alias("found"), (F.count("hit") / F.count("*")).alias("recall"))
