"""Queries of the supervised ranker and its comparisons."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.operators import learn
from lexbridge.operators import lexicon as L
from lexbridge.operators.signals import SIGNALS
from lexbridge.plans import sqltext as Q
from lexbridge.plans.book import Book
from lexbridge.plans.lexicon_queries import P1, P3, P5, _sql
from lexbridge.storage import Scratch

_book = Book()
QUERIES, ORACLES = _book.queries, _book.oracles
# Fixed weights for the scoring query, so that SQL can say the same.
FIXED = {"crawl_context": 0.4, "crawl_time": 0.1, "ency_context": 0.5, "ency_topic": 0.6, "edit": -0.1, "freq": -0.02, "rr_ency_topic": 0.7, "rr_ency_context": 0.5, "_constant": 0.05}

_POSITIVE = "pos AS (SELECT d.pair_id, d.f, d.e FROM dict d JOIN words w ON d.pair_id = w.pair_id AND d.f = w.f JOIN targets t ON d.pair_id = t.pair_id AND d.e = t.e WHERE w.part = 'train')"
_NEGATIVE = f"""num AS (SELECT pair_id, e, row_number() OVER (PARTITION BY pair_id ORDER BY e) - 1 AS no, count(*) OVER (PARTITION BY pair_id) AS size FROM targets),
want AS (SELECT pair_id, f, count(*) * 3 AS wanted FROM pos GROUP BY ALL),
draw AS (SELECT pair_id, f, wanted, unnest(range(1, wanted + 11)) AS r FROM want),
drawn AS (SELECT d.pair_id, d.f, n.e, d.wanted, min(d.r) AS r FROM draw d JOIN num n ON d.pair_id = n.pair_id AND n.no = {Q.HASH.format("d.f || CAST(d.r AS VARCHAR)")} % n.size
  WHERE (d.pair_id, d.f, n.e) NOT IN (SELECT pair_id, f, e FROM dict) GROUP BY ALL),
neg AS (SELECT pair_id, f, e, r FROM drawn QUALIFY row_number() OVER (PARTITION BY pair_id, f ORDER BY r) <= wanted)"""


def _positive(w: L.World) -> DataFrame:
    return w.dictionary.join(w.words.where("part = 'train'").select("pair_id", "f"), ["pair_id", "f"]).join(w.targets.select("pair_id", "e"), ["pair_id", "e"]).select("pair_id", "f", "e")


@_book.add("l_negatives", _sql("SELECT pair_id, f, e, r FROM neg", Q.base(P3), _POSITIVE, _NEGATIVE))
def l_negatives(spark: SparkSession, sf: str) -> DataFrame:
    w = L.world(spark, sf, P3)
    return learn.negatives(_positive(w), w)


def _tables(spark: SparkSession, sf: str, pairs: tuple[str, ...], parts: tuple[str, ...] = ("train", "test"), ratio: int = 3) -> tuple[L.World, dict[str, DataFrame], DataFrame]:
    """Features of the listed candidates of each part, and training rows, which are written once.

    Features are written only for ``ratio`` 0, where the training rows are still to be chosen.
    """
    scratch = Scratch(spark, "features")
    w = L.world(spark, sf, pairs)
    listed = {}
    for part in parts:
        words = w.words.where(F.col("part") == part)
        listed[part] = L.block_features(L.block_lists(w, words, wide=True), w, words)
        if not ratio:
            listed[part] = scratch.table(listed[part], part)
    rows = scratch.table(learn.training_rows(listed["train"], w, w.words.where("part = 'train'"), ratio), "rows") if ratio and "train" in parts else None
    return w, listed, rows


_ROWS = (
    Q.base(P1), Q.signatures("train"), Q.scores("train"), Q.lists(), Q.features(), _POSITIVE, _NEGATIVE,
    """chosen AS (SELECT pair_id, f, e, 1 AS label FROM pos UNION ALL SELECT pair_id, f, e, 0 FROM neg),
rows AS (SELECT c.pair_id, c.f, c.e, """ + ", ".join(f"coalesce(x.{c}, 0.0::DOUBLE) AS {c}" for c in L.FEATURES if c not in ("edit", "freq", "same_string")) + f""",
  {Q.edit("c.f", "c.e")} AS edit, round(abs(ln(w.rel) - ln(t.rel)), 6) AS freq, CASE WHEN c.f = c.e THEN 1 ELSE 0 END AS same_string, c.label
  FROM chosen c LEFT JOIN feats x USING (pair_id, f, e) JOIN words w ON c.pair_id = w.pair_id AND c.f = w.f JOIN targets t ON c.pair_id = t.pair_id AND c.e = t.e)""",
)
_TERMS = [(a, b) for i, a in enumerate([*L.FEATURES, "label"]) for b in [*L.FEATURES, "label"][i:]]


@_book.add("l_gram", _sql("SELECT * FROM (" + " UNION ALL ".join(f"SELECT pair_id, '{a}*{b}' AS term, round(sum({a} * {b})::DOUBLE, 4) AS value FROM rows GROUP BY pair_id" for a, b in _TERMS) + ")", *_ROWS))
def l_gram(spark: SparkSession, sf: str) -> DataFrame:
    return learn.gram(_tables(spark, sf, P1, ("train",))[2])


_VALUE = " + ".join(f"{w!r}::DOUBLE" + (f" * {k}" if k != "_constant" else "") for k, w in sorted(FIXED.items(), key=lambda x: (x[0] != "_constant", x[0])))


@_book.add("l_score_fixed", _sql(f"SELECT pair_id, f, e, floor(score * 1000 + 0.005) / 1000 AS score, position FROM (SELECT *, row_number() OVER (PARTITION BY pair_id, f ORDER BY score DESC, e) AS position FROM (SELECT pair_id, f, e, round({_VALUE}, 5) AS score FROM feats)) WHERE position <= 10", Q.base(P1), Q.signatures("test"), Q.scores("test"), Q.lists(), Q.features()))
def l_score_fixed(spark: SparkSession, sf: str) -> DataFrame:
    w = L.world(spark, sf, P1)
    words = w.words.where("part = 'test'")
    feats = L.block_features(L.block_lists(w, words, wide=True), w, words)
    ranked = learn.score(feats, {p: FIXED for p in P1}, places=5).where("position <= 10")
    return ranked.withColumn("score", F.floor(F.col("score") * 1000 + 0.005) / 1000)  # no score lies on an edge


def _models(key: str, **how) -> None:
    @_book.add(key)
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return learn.fit(_tables(spark, sf, P1, ("train",))[2], **how)


_models("l_sgd", update="exact", passes=100)
_models("l_sgd_plain", update="plain", passes=100)
_models("l_sgd_adaptive", update="adaptive", passes=100)
_models("l_sgd_scaled", update="scaled", passes=100)
_models("l_logistic", loss="logistic", update="exact", passes=100)
_models("l_closed_form", update="closed")


@_book.add("l_pooled")
def l_pooled(spark: SparkSession, sf: str) -> DataFrame:
    """One model for two languages, beside one for each."""
    rows = _tables(spark, sf, ("px_cognate", "px_far"), ("train",))[2]
    return learn.fit(rows, update="closed", per="pooled").unionByName(learn.fit(rows, update="closed"))


@_book.add("l_weight_report")
def l_weight_report(spark: SparkSession, sf: str) -> DataFrame:
    """Learned weights of a related language, whose words are spelled alike, and of an unrelated one."""
    rows = _tables(spark, sf, ("px_cognate", "px_far"), ("train",))[2]
    models = learn.fit_trials(rows, {"all": (L.FEATURES, "squared")})
    names = F.lit([*L.FEATURES, "_constant"])
    wide = models.select("pair_id", F.explode(F.arrays_zip(names.alias("feature"), F.col("w").alias("w"))).alias("x"))
    pick = lambda p: F.max(F.when(F.col("pair_id") == p, F.col("x.w")))
    return wide.groupBy(F.col("x.feature").alias("feature")).agg(pick("px_cognate").alias("related"), pick("px_far").alias("unrelated"))


@_book.add("l_library")
def l_library(spark: SparkSession, sf: str) -> DataFrame:
    """The library's linear regression on the same rows: coefficients by feature."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import LinearRegression

    rows = _tables(spark, sf, P1, ("train",))[2]
    x = VectorAssembler(inputCols=L.FEATURES, outputCol="x").transform(rows.select(*[F.col(c).cast("double").alias(c) for c in L.FEATURES], F.col("label").cast("double").alias("label")))
    model = LinearRegression(featuresCol="x", labelCol="label", regParam=1e-6).fit(x)
    return spark.createDataFrame([(f, float(c)) for f, c in zip([*L.FEATURES, "_constant"], [*model.coefficients, model.intercept], strict=True)], "feature string, weight double")


@_book.add("l_induce")
def l_induce(spark: SparkSession, sf: str) -> DataFrame:
    """The induced lexicon: the first five candidates of each test word by the fitted model."""
    _, listed, rows = _tables(spark, sf, P1)
    return learn.score(listed["test"], learn.weights_of(learn.fit(rows))).where("position <= 5")


# The first six features that ``w_greedy_curve`` chooses on the dev third (their scores and reciprocal ranks).
SELECTED = ("ency_topic", "ency_context", "edit", "crawl_context", "crawl_time", "freq")


def _fused(held: DataFrame) -> DataFrame:
    """Rank fusion as a model of the packed candidates: the mean of the reciprocal ranks."""
    pairs = held.select("pair_id").distinct()
    w = [1 / len(SIGNALS) if c.startswith("rr_") else 0.0 for c in L.FEATURES] + [0.0]
    return pairs.select("pair_id", F.lit("fusion").alias("trial"), F.array(*map(F.lit, w)).alias("w"))


def _lexicon(spark: SparkSession, sf: str, ks: tuple[int, ...] = (10,)) -> DataFrame:
    """(pair_id, trial, k, n, accuracy) of fusion, the model of the selected features, and that of all, on the test third."""
    scratch = Scratch(spark, "lexicon")
    w, listed, rows = _tables(spark, sf, P5)
    held = scratch.table(learn.packed(listed["test"]), "held")
    trials = {"supervised": ([c for f in SELECTED for c in learn.columns_of(f, "signal")], "squared"), "supervised_all": (L.FEATURES, "squared")}
    models = scratch.table(learn.fit_trials(rows, trials).unionByName(_fused(held)), "models")
    return learn.trial_accuracy(w.words.where("part = 'test'"), held, models, ks)


@_book.add("w_lexicon_top10")
def w_lexicon_top10(spark: SparkSession, sf: str) -> DataFrame:
    """Top-10 accuracy of rank fusion and of the supervised model on all pairs, with a row of means and the relative gain."""
    wide = _lexicon(spark, sf).groupBy("pair_id", "n").pivot("trial", ["fusion", "supervised", "supervised_all"]).agg(F.max("accuracy"))
    mean = wide.agg(F.sum("n").alias("n"), *[F.avg(c).alias(c) for c in wide.columns[2:]]).select(F.lit("mean").alias("pair_id"), "n", *wide.columns[2:])
    return wide.unionByName(mean).withColumn("gain", F.col("supervised") / F.col("fusion") - 1)


@_book.add("w_lexicon_quartiles")
def w_lexicon_quartiles(spark: SparkSession, sf: str) -> DataFrame:
    """Spread over languages: quartiles of the accuracy at 1, 5 and 10."""
    quarter = lambda q: F.round(F.percentile("accuracy", F.lit(q)), 6)
    return _lexicon(spark, sf, (1, 5, 10)).groupBy("trial", "k").agg(F.count("*").alias("pairs"), quarter(0.25).alias("q1"), quarter(0.5).alias("median"), quarter(0.75).alias("q3"), F.round(F.avg("accuracy"), 6).alias("mean"))


@_book.add("w_greedy_curve")
def w_greedy_curve(spark: SparkSession, sf: str) -> DataFrame:
    """Features in the order a greedy search chooses them by the mean dev accuracy over pairs, and the model of all."""
    scratch = Scratch(spark, "greedy")
    w, listed, rows = _tables(spark, sf, P3, ("train", "dev"))
    held = scratch.table(learn.packed(listed["dev"]), "held")
    out = learn.greedy(rows, held, w.words.where("part = 'dev'"), most=6, group="signal")
    return spark.createDataFrame(out, "step int, feature string, pair_id string, accuracy double")


@_book.add("w_loss_variants")
def w_loss_variants(spark: SparkSession, sf: str) -> DataFrame:
    """Dev accuracy of squared and logistic loss, and how sure their difference is."""
    scratch = Scratch(spark, "losses")
    w, listed, rows = _tables(spark, sf, P3, ("train", "dev"))
    models = scratch.table(learn.fit_trials(rows, {x: (L.FEATURES, x) for x in ("squared", "logistic")}), "models")
    hits = scratch.table(learn.trial_hits(w.words.where("part = 'dev'"), scratch.table(learn.packed(listed["dev"]), "held"), models), "hits")
    one = {x: hits.where(F.col("trial") == x).select("pair_id", "f", "hit") for x in ("squared", "logistic")}
    acc = [one[k].groupBy("pair_id").agg(F.avg("hit").alias(k)) for k in one]
    return acc[0].join(acc[1], "pair_id").join(learn.paired_bootstrap(one["squared"], one["logistic"], 200), "pair_id")


@_book.add("w_negative_ratio")
def w_negative_ratio(spark: SparkSession, sf: str) -> DataFrame:
    """Dev accuracy by the number of negatives for each positive."""
    scratch = Scratch(spark, "ratios")
    w, listed, _ = _tables(spark, sf, P3, ("train", "dev"), 0)
    held, words, out = scratch.table(learn.packed(listed["dev"]), "held"), w.words.where("part = 'dev'"), None
    for ratio in range(1, 11):
        rows = learn.training_rows(listed["train"], w, w.words.where("part = 'train'"), ratio)
        models = learn.fit_trials(rows, {str(ratio): (L.FEATURES, "squared")})
        out = models if out is None else out.unionByName(models)
    acc = learn.trial_accuracy(words, held, scratch.table(out, "models"), (1, 10))
    wide = acc.groupBy("pair_id", F.col("trial").cast("int").alias("ratio"), "n").agg(*[F.max(F.when(F.col("k") == k, F.col("accuracy"))).alias(f"top_{k}") for k in (1, 10)])
    return wide
