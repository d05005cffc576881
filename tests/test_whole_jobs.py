"""Queries that once did less than the whole job."""

from types import SimpleNamespace

from pyspark.sql import functions as F

from lexbridge.llm.html import main_text
from lexbridge.plans import mt_queries, word_queries


def test_feature_rows_keep_phrases_of_seven_words(spark):
    part = spark.createDataFrame([("p", "a b c d e f g h".split())], "pair_id string, f array<string>")
    grams = {r["f"] for r in mt_queries.source_grams(part).collect()}
    assert {"a", "a b c d", "a b c d e f g", "b c d e f g h"} <= grams and "a b c d e f g h" not in grams


def test_phrases_of_seven_words_are_listed(spark, monkeypatch):
    asked = []

    def stop(spark, sf, most=2):
        asked.append(most)
        raise StopIteration

    monkeypatch.setattr(mt_queries, "_phrases", stop)
    for query in (mt_queries.w_phrase_scores, mt_queries.p_composition):
        try:
            query(spark, "")
        except StopIteration:
            pass
    assert asked == [7, 7]


def test_every_held_out_name_is_spelled(spark, monkeypatch):
    pairs = spark.range(3000).select(F.concat(F.lit("f"), "id").alias("f"), F.concat(F.lit("e"), "id").alias("e"), F.lit(1).alias("n"))
    monkeypatch.setattr(word_queries, "_names", lambda spark, sf: (SimpleNamespace(english=None), pairs))
    monkeypatch.setattr(word_queries.S, "vocabulary", lambda side: pairs)
    monkeypatch.setattr(word_queries.T, "fit_char_model", lambda train, iters: ({}, []))
    monkeypatch.setattr(word_queries.T, "char_lm", lambda vocab: None)
    monkeypatch.setattr(word_queries.T, "transliterate", lambda words, *_: words)
    hyps, _, test = word_queries._spelled(spark, "")
    held_out = pairs.where(F.substring(F.md5("f"), 1, 1) < "4").count()
    assert hyps.count() == test.count() == held_out > 300


def test_the_whole_devtest_part_is_judged(spark, monkeypatch):
    sents = spark.range(200).select(F.lit("p").alias("pair_id"), F.col("id").cast("string").alias("sent_id"), F.array_repeat(F.lit("a"), (F.col("id") % 60 + 1).cast("int")).alias("f"), F.array(F.lit("b")).alias("e"), F.when(F.col("id") < 150, "devtest").otherwise("train").alias("part"), F.lit("1").alias("digit"))
    monkeypatch.setattr(mt_queries.C, "bitext", lambda *_: sents)
    monkeypatch.setattr(mt_queries.mt, "phrase_table", lambda *_, **__: (None, None))
    assert mt_queries.Setting(spark, "", "p").test.count() == 150


def test_pages_without_end_tags_keep_their_article():
    article = "<article><p>one</p><p>two</p></article>"
    for before in ("<head><title>t</title><body>", "<body><svg viewBox='0 0 1 1'/>", "<body><object data=x />", "<body><div><svg><path d=x></div>", "<body><p><select><option>a</p>"):
        assert main_text(f"<html>{before}{article}") == "one\n\ntwo"
    assert main_text(f"<body><svg/>{article}<svg><text>icon</text></svg>") == "one\n\ntwo"
