"""The six signals of a set of source words, rank fusion, features, and accuracy."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexbridge.operators import blocks
from lexbridge.operators import signals as S
from lexbridge.sources import corpora
from lexbridge.sources.tables import table
from lexbridge.storage import Scratch

FEATURES = [*S.SIGNALS, *[f"rr_{s}" for s in S.SIGNALS], "same_string"]


class World:
    """Tables of some language pairs that every method starts from.

    Each is written to the shared folder when it is first used and read back after that, so the documents are scanned
    and cut into words once, whatever number of signals follows.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, pairs: tuple[str, ...] = corpora.DEFAULT, rho: str = "6"):
        self.spark, self.sf_dir, self.pairs, self.rho = spark, sf_dir, pairs, rho
        self.scratch = Scratch(spark, "world")

    @cached_property
    def _sides(self) -> tuple[DataFrame, DataFrame]:
        lines = self.scratch.table(corpora.english_lines(self.spark, self.sf_dir), "lines")
        return corpora.comparable(lines, self.pairs, self.rho)

    @cached_property
    def source(self) -> DataFrame:
        return self.scratch.table(self._sides[0], "source")

    @property
    def english(self) -> DataFrame:
        """The same lines for every pair, so they are read from the stored lines and not written once a pair."""
        return self._sides[1]

    @cached_property
    def english_words(self) -> DataFrame:
        """The English side's vocabulary."""
        return self.scratch.table(S.vocabulary(self.english), "english_words")

    @cached_property
    def dictionary(self) -> DataFrame:
        return self.scratch.table(corpora.dictionary_of(self.english_words.select("pair_id", F.col("word").alias("e")), self.pairs), "dictionary")

    @cached_property
    def words(self) -> DataFrame:
        """Source words with their third."""
        return self.scratch.table(S.source_words(S.vocabulary(self.source), self.dictionary), "words")

    @cached_property
    def targets(self) -> DataFrame:
        """English candidates."""
        return self.scratch.table(S.candidates(self.english_words), "targets")

    @cached_property
    def days(self) -> DataFrame:
        docs = table(self.spark, self.sf_dir, "documents", "doc_id")
        return self.scratch.table(corpora.dated(docs, table(self.spark, self.sf_dir, "events", "event_id", "ts")), "days")

    @cached_property
    def linked(self) -> DataFrame:
        """Encyclopedia pages that both sides have."""
        pages = lambda side: side.where("corpus = 'ency'").select("pair_id", "doc_id").distinct()
        return self.scratch.table(pages(self.source).intersect(pages(self.english)), "linked")

    @cached_property
    def seed(self) -> DataFrame:
        """The dictionary of the training third only, so that no tested word helps to project contexts."""
        return self.scratch.table(self.dictionary.join(self.words.where("part = 'train'").select("pair_id", "f"), ["pair_id", "f"], "left_semi"), "seed")


def world(spark: SparkSession, sf_dir: str, pairs: tuple[str, ...] = corpora.DEFAULT, rho: str = "6") -> World:
    return World(spark, sf_dir, pairs, rho)


def seed_dictionary(w: World) -> DataFrame:
    return w.seed


def signatures(w: World, words: DataFrame, names: tuple[str, ...] = tuple(S.SIGNALS)) -> dict[str, tuple[DataFrame, DataFrame]]:
    """Source and English signatures of each of the cosine signals in ``names``."""
    keep_f, keep_e = words.select("pair_id", F.col("f").alias("word")), w.targets.select("pair_id", F.col("e").alias("word"))
    out = {}
    if "ency_topic" in names:
        out["ency_topic"] = S.topic_signature(w.source, keep_f, w.linked), S.topic_signature(w.english, keep_e, w.linked)
    if "crawl_time" in names:
        out["crawl_time"] = S.temporal_signature(w.source, keep_f, w.days), S.temporal_signature(w.english, keep_e, w.days)
    for corpus in ("crawl", "ency"):
        if f"{corpus}_context" in names:
            out[f"{corpus}_context"] = S.context_signatures(w.source, w.english, keep_f, keep_e, seed_dictionary(w), corpus)
    return out


def signal_scores(w: World, words: DataFrame, names: tuple[str, ...] = tuple(S.SIGNALS)) -> dict[str, DataFrame]:
    """(pair_id, f, e, score) for each signal; absent pairs of a cosine signal have no common key.

    A day is a key of nearly all words, so the temporal signal is added up by blocks; pairs of the others are shuffled.
    """
    out = {name: (blocks.cosine if name == "crawl_time" else S.sparse_cosine)(*both) for name, both in signatures(w, words, names).items()}
    if {"edit", "freq"} & set(names):
        spelled = S.spelled_pairs(words, w.targets)
        for name in ("edit", "freq"):
            if name in names:
                out[name] = spelled.select("pair_id", "f", "e", F.col(name).alias("score"))
    return {name: out[name] for name in names}


def ranked_lists(scores: dict[str, DataFrame], n: int = 1000, sides: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(pair_id, f, e, signal, score, rank): each signal's list of the first n; their union is the pruned candidate set.

    With ``sides`` (source words and candidates with their frequencies), the frequency list needs no comparison of words,
    and the spelling list no sort.
    """
    quick = {"freq": S.top_freq, "edit": S.top_edit} if sides else {}
    out = None
    for name, scored in scores.items():
        rows = quick[name](*sides, n) if name in quick else S.top_lists(scored, S.SIGNALS[name], n)
        rows = rows.withColumn("signal", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    return out


def fusion(lists: DataFrame, n_signals: int) -> DataFrame:
    """Unsupervised ranking: the mean of reciprocal ranks over all signals, absent ones counting 0."""
    fused = lists.groupBy("pair_id", "f", "e").agg(F.round(F.sum(1.0 / F.col("rank")) / n_signals, 6).alias("score"))
    return positions(fused)


def positions(scored: DataFrame) -> DataFrame:
    """``scored`` with the final place of each candidate; ties go by word."""
    return scored.withColumn("position", F.row_number().over(Window.partitionBy("pair_id", "f").orderBy(F.col("score").desc(), "e")).cast("long"))


def features(lists: DataFrame, w: World, words: DataFrame) -> DataFrame:
    """(pair_id, f, e, 13 features, label) of the pruned candidates; edit and frequency are computed for all of them."""
    agg = []
    for s in S.SIGNALS:
        hit = F.col("signal") == s
        if s not in ("edit", "freq"):
            agg.append(F.coalesce(F.max(F.when(hit, F.col("score"))), F.lit(0.0)).alias(s))
        agg.append(F.coalesce(F.max(F.when(hit, 1.0 / F.col("rank"))), F.lit(0.0)).alias(f"rr_{s}"))
    wide = lists.groupBy("pair_id", "f", "e").agg(*agg)
    return with_spelling(wide, w, words)


def with_spelling(wide: DataFrame, w: World, words: DataFrame) -> DataFrame:
    f = words.select("pair_id", "f", F.col("rel").alias("_rf"))
    e = w.targets.select("pair_id", "e", F.col("rel").alias("_re"))
    out = wide.join(f, ["pair_id", "f"]).join(e, ["pair_id", "e"])
    out = out.withColumn("edit", F.round(S.edit_norm(S.romanize(F.col("f")), F.col("e")), 6)).withColumn("freq", F.round(F.abs(F.ln("_rf") - F.ln("_re")), 6))
    truth = w.dictionary.withColumn("label", F.lit(1))
    out = out.withColumn("same_string", (F.col("f") == F.col("e")).cast("int")).join(truth, ["pair_id", "f", "e"], "left")
    return out.select("pair_id", "f", "e", *FEATURES, F.coalesce("label", F.lit(0)).alias("label"))


def block_lists(w: World, words: DataFrame, names: tuple[str, ...] = tuple(S.SIGNALS), n: int | tuple[int, ...] = 1000, **how) -> DataFrame:
    """A row a source word with the candidates of ``ranked_lists``, of which no row is shuffled; see ``blocks.lists``."""
    return blocks.lists(words, w.targets, signatures(w, words, names), names, n, **how)


def block_fusion(packed: DataFrame) -> DataFrame:
    """``fusion`` of the lists of ``block_lists``, with their ``n``."""
    rows = packed.select("pair_id", "f", "n", F.posexplode("cands").alias("pos", "x"))
    return rows.select("pair_id", "f", F.col("x.e").alias("e"), F.col("x.score").alias("score"), (F.col("pos") + 1).cast("long").alias("position"), "n")


def _right(words: DataFrame, dictionary: DataFrame) -> DataFrame:
    """(pair_id, f, right): the translations of source words, of which there are a few thousand a pair."""
    own = dictionary.join(F.broadcast(words.select("pair_id", "f")), ["pair_id", "f"], "left_semi")
    return F.broadcast(own.groupBy("pair_id", "f").agg(F.collect_list("e").alias("right")))


def block_features(packed: DataFrame, w: World, words: DataFrame) -> DataFrame:
    """``features`` of the lists of ``block_lists`` with ``wide``."""
    rows = packed.select("pair_id", "f", F.inline("cands")).join(_right(words, w.dictionary), ["pair_id", "f"], "left")
    label = F.coalesce(F.array_contains("right", F.col("e")), F.lit(False)).cast("int").alias("label")
    return rows.withColumn("same_string", (F.col("f") == F.col("e")).cast("int")).select("pair_id", "f", "e", *FEATURES, label)


def block_first_right(packed: DataFrame, words: DataFrame, dictionary: DataFrame) -> DataFrame:
    """(pair_id, f, e, position): the first right translation in the lists of ``block_lists``."""
    place = F.transform("right", lambda e: F.struct(F.array_position("cands.e", e).alias("position"), e.alias("e")))
    best = F.array_min(F.filter(place, lambda x: x["position"] > 0))
    rows = packed.join(_right(words, dictionary), ["pair_id", "f"]).select("pair_id", "f", best.alias("x")).where("x is not null")
    return rows.select("pair_id", "f", "x.e", "x.position")


def topk_accuracy(ranked: DataFrame, words: DataFrame, dictionary: DataFrame, ks: tuple[int, ...] = (1, 10)) -> DataFrame:
    """(pair_id, n, top_k...): share of words with a right translation among the first k; words without any count."""
    right = ranked.join(dictionary, ["pair_id", "f", "e"], "left_semi").groupBy("pair_id", "f").agg(F.min("position").alias("best"))
    judged = words.select("pair_id", "f").join(right, ["pair_id", "f"], "left")
    return judged.groupBy("pair_id").agg(F.count("*").alias("n"), *[F.round(F.avg(F.when(F.col("best") <= k, 1.0).otherwise(0.0)), 6).alias(f"top_{k}") for k in ks])


def gold_rank_report(ranked: DataFrame, words: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Mean reciprocal position of the first right word, and the share of words that have one at all."""
    right = ranked.join(dictionary, ["pair_id", "f", "e"], "left_semi").groupBy("pair_id", "f").agg(F.min("position").alias("best"))
    judged = words.select("pair_id", "f").join(right, ["pair_id", "f"], "left")
    return judged.groupBy("pair_id").agg(F.count("*").alias("n"), F.round(F.avg(F.coalesce(1.0 / F.col("best"), F.lit(0.0))), 6).alias("mrr"), F.round(F.avg(F.col("best").isNotNull().cast("double")), 6).alias("reachable"))
