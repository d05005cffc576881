"""Inducing phrase pairs with a filtered search, and scoring phrase pairs from comparable corpora."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexbridge.operators import signals as S
from lexbridge.operators.learn import linear
from lexbridge.operators.lexicon import World
from lexbridge.storage import Scratch


def inventory(side: DataFrame, most: int = 3, min_count: int = 5) -> DataFrame:
    """(pair_id, phrase, n_words, n): frequent phrases of all lengths, counted in one pass and one shuffle.

    Pruning by frequent shorter parts would shuffle every longer phrase once for each part, where counting combines them first.
    """
    grams = F.flatten(F.transform(F.sequence(F.lit(1), F.least(F.lit(most), F.size("ws"))), lambda n: F.transform(F.sequence(F.lit(1), F.size("ws") - n + 1), lambda i: F.struct(F.array_join(F.slice("ws", i, n), " ").alias("phrase"), n.cast("long").alias("n_words")))))
    rows = side.where(F.size("ws") > 0).select("pair_id", F.explode(grams).alias("g")).select("pair_id", "g.phrase", "g.n_words")
    return rows.groupBy("pair_id", "phrase", "n_words").agg(F.count("*").alias("n")).where(F.col("n") >= min_count)


def word_link_pairs(f: DataFrame, e: DataFrame, lexicon: DataFrame, min_share: float = 0.5) -> DataFrame:
    """Phrase pairs of which at least ``min_share`` of the source words have a linked word on the other side.

    Phrases are split into words, joined through the lexicon and counted: the blocking key is a translated word.
    """
    fw = f.select("pair_id", F.col("phrase").alias("f"), F.col("n_words").alias("nf"), F.col("n").alias("cf"), F.explode(F.array_distinct(F.split("phrase", " "))).alias("w"))
    ew = e.select("pair_id", F.col("phrase").alias("e"), F.col("n_words").alias("ne"), F.col("n").alias("ce"), F.explode(F.array_distinct(F.split("phrase", " "))).alias("v"))
    linked = fw.join(lexicon.select("pair_id", F.col("f").alias("w"), F.col("e").alias("v")).distinct(), ["pair_id", "w"]).join(ew, ["pair_id", "v"])
    counted = linked.groupBy("pair_id", "f", "e", "nf", "ne", "cf", "ce").agg(F.count_distinct("w").alias("hits"))
    return counted.where(F.col("hits") / F.col("nf") >= min_share)


def cascade(f: DataFrame, e: DataFrame, lexicon: DataFrame, totals: tuple[int, int], max_diff: int = 1, max_gap: float = 1.5, min_share: float = 0.5) -> DataFrame:
    """Candidates with how far each got: (pair_id, f, e, stage) where stage 1 is word links, 2 length, 3 frequency."""
    pairs = word_link_pairs(f, e, lexicon, min_share)
    length = F.abs(F.col("nf") - F.col("ne")) <= max_diff
    gap = F.abs(F.ln(F.col("cf") / F.lit(float(totals[0]))) - F.ln(F.col("ce") / F.lit(float(totals[1])))) <= max_gap
    return pairs.select("pair_id", "f", "e", F.when(length & gap, 3).when(length, 2).otherwise(1).cast("long").alias("stage"))


def occurrences(side: DataFrame, phrases: DataFrame, most: int = 7) -> DataFrame:
    """``side`` with phrases as units: (pair_id, doc_id, corpus, line_no, pos, word, before, after); only needed phrases are kept."""
    spans = side.select("pair_id", "doc_id", "corpus", "line_no", "ws", F.posexplode("ws").alias("pos", "_w"))
    spans = spans.select("pair_id", "doc_id", "corpus", "line_no", "ws", "pos", F.explode(F.sequence(F.lit(1), F.least(F.lit(most), F.size("ws") - F.col("pos")))).alias("n"))
    around = F.filter(F.array(*[F.when(F.col("pos") - d >= 0, F.get("ws", F.col("pos") - d)) for d in (2, 1)], *[F.get("ws", F.col("pos") + F.col("n") + d) for d in (0, 1)]), lambda x: x.isNotNull())
    units = spans.select("pair_id", "doc_id", "corpus", "line_no", "pos", F.array_join(F.slice("ws", F.col("pos") + 1, F.col("n")), " ").alias("word"), around.alias("around"))
    return units.join(phrases.select("pair_id", F.col("phrase").alias("word")).distinct(), ["pair_id", "word"], "left_semi")


def phrasal_scores(pairs: DataFrame, source: DataFrame, english: DataFrame, days: DataFrame, seed: DataFrame, most: int = 7) -> DataFrame:
    """(pair_id, f, e, phr_topic, phr_time, phr_ctx_crawl, phr_ctx_ency) of given pairs: cosines of whole phrases."""
    scratch = Scratch(pairs.sparkSession, "phrasal")
    units = {}
    for s, side, col in (("f", source, "f"), ("e", english, "e")):
        wanted = pairs.select("pair_id", F.col(col).alias("phrase"))
        units[s] = scratch.table(occurrences(side, wanted, most), f"units_{s}")
    linked = source.where("corpus = 'ency'").select("pair_id", "doc_id").intersect(english.where("corpus = 'ency'").select("pair_id", "doc_id"))

    def counted(rows: DataFrame) -> DataFrame:
        return rows.groupBy("pair_id", "word", "key").agg(F.count("*").cast("double").alias("c"))

    out = pairs.select("pair_id", "f", "e").distinct()
    sigs = {}
    for s in units:
        ency, crawl = units[s].where("corpus = 'ency'"), units[s].where("corpus = 'crawl'")
        sigs["phr_topic", s] = counted(ency.join(linked, ["pair_id", "doc_id"], "left_semi").select("pair_id", "word", F.col("doc_id").cast("string").alias("key")))
        sigs["phr_time", s] = counted(crawl.join(days, "doc_id").select("pair_id", "word", F.col("day").cast("string").alias("key")))
        for name, rows in (("phr_ctx_crawl", crawl), ("phr_ctx_ency", ency)):
            raw = counted(rows.select("pair_id", "word", F.explode("around").alias("key")))
            keys = seed.select("pair_id", F.col("e").alias("key")).distinct()
            sigs[name, s] = S.project_context(raw, seed) if s == "f" else raw.join(keys, ["pair_id", "key"], "left_semi")
    for name in ("phr_topic", "phr_time", "phr_ctx_crawl", "phr_ctx_ency"):
        out = out.join(cosine_for(pairs, S._unit(sigs[name, "f"]), S._unit(sigs[name, "e"])).withColumnRenamed("score", name), ["pair_id", "f", "e"], "left")
    return out.fillna(0.0)


def similarities(linked: DataFrame, w: World, most: int = 7) -> DataFrame:
    """Phrasal and lexical similarities of phrase pairs (pair_id, f, e, links): the signals over whole phrases, and the
    means over their word links of the words' topic, time, context and spelling."""
    scratch = Scratch(linked.sparkSession, "similarities")
    cell = F.explode(F.filter(F.split("links", " "), lambda x: x != "")).alias("l")
    cells = linked.select("pair_id", F.split("f", " ").alias("fw"), F.split("e", " ").alias("ew"), cell)
    words = cells.select("pair_id", F.get("fw", F.split("l", "-")[0].cast("int")).alias("f"), F.get("ew", F.split("l", "-")[1].cast("int")).alias("e")).distinct()
    units = scratch.table(linked.select("pair_id", "f", "e").unionByName(words).distinct(), "units")
    phrasal = scratch.table(phrasal_scores(units, w.source, w.english, w.days, w.seed, most), "phrasal")
    names = {"phr_topic": "topic", "phr_time": "time", "phr_ctx_crawl": "ctx_crawl", "phr_ctx_ency": "ctx_ency"}
    scored = phrasal.select("pair_id", "f", "e", *[F.col(a).alias(b) for a, b in names.items()], F.round(S.edit_norm(S.romanize(F.col("f")), F.col("e")), 6).alias("edit"))
    lexical = lexical_scores(linked, scored, [*names.values(), "edit"])
    return phrasal.join(lexical, ["pair_id", "f", "e"])


def cosine_for(pairs: DataFrame, a: DataFrame, b: DataFrame) -> DataFrame:
    """(pair_id, f, e, score) of given pairs only; pairs without a common key have no row."""
    x = a.select("pair_id", F.col("word").alias("f"), "key", F.col("unit").alias("x"))
    y = b.select("pair_id", F.col("word").alias("e"), "key", F.col("unit").alias("y"))
    both = pairs.select("pair_id", "f", "e").distinct().join(x, ["pair_id", "f"]).join(y, ["pair_id", "e", "key"])
    return both.groupBy("pair_id", "f", "e").agg(F.round(F.sum(F.col("x") * F.col("y")), 6).alias("score"))


def lexical_scores(pairs: DataFrame, word_scores: DataFrame, metrics: list[str]) -> DataFrame:
    """Means over links of word-pair scores: (pair_id, f, e, n_links, lex_<metric>...); ``pairs`` has links as "i-j" text.

    A word pair without a score counts 0; a phrase pair without links has nulls.
    """
    link = F.filter(F.split("links", " "), lambda x: x != "")
    rows = pairs.select("pair_id", "f", "e", F.split("f", " ").alias("fw"), F.split("e", " ").alias("ew"), F.explode_outer(link).alias("l"))
    rows = rows.select("pair_id", "f", "e", F.get("fw", F.split("l", "-")[0].cast("int")).alias("wf"), F.get("ew", F.split("l", "-")[1].cast("int")).alias("we"))
    scored = rows.join(word_scores.select("pair_id", F.col("f").alias("wf"), F.col("e").alias("we"), *metrics), ["pair_id", "wf", "we"], "left")
    mean = lambda m: F.round(F.avg(F.when(F.col("wf").isNotNull(), F.coalesce(m, F.lit(0.0)))), 8).alias(f"lex_{m}")
    return scored.groupBy("pair_id", "f", "e").agg(F.count("wf").alias("n_links"), *[mean(m) for m in metrics])


def induce_links(pairs: DataFrame, lexicon: DataFrame) -> DataFrame:
    """``pairs`` (pair_id, f, e) with links: for each source word its best-scored word of the other side."""
    spread = pairs.select("pair_id", "f", "e", F.posexplode(F.split("f", " ")).alias("i", "wf"), F.split("e", " ").alias("ew"))
    spread = spread.select("pair_id", "f", "e", "i", "wf", F.posexplode("ew").alias("j", "we"))
    held = spread.join(lexicon.select("pair_id", F.col("f").alias("wf"), F.col("e").alias("we"), "score"), ["pair_id", "wf", "we"])
    best = held.withColumn("r", F.row_number().over(Window.partitionBy("pair_id", "f", "e", "i").orderBy(F.col("score").desc(), "j"))).where("r = 1")
    linked = best.groupBy("pair_id", "f", "e").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", "j"))), lambda x: F.concat(x["i"].cast("string"), F.lit("-"), x["j"].cast("string"))), " ").alias("links"))
    return pairs.join(linked, ["pair_id", "f", "e"], "left").fillna("", ["links"])


def composition_features(f: DataFrame, english: DataFrame, lexicon: DataFrame, total: int) -> DataFrame:
    """For two-word phrases: association, lexical cover, and how often their word-by-word translation occurs in either order."""
    two = f.where("n_words = 2").select("pair_id", "phrase", "n", F.split("phrase", " ")[0].alias("a"), F.split("phrase", " ")[1].alias("b"))
    one = f.where("n_words = 1").select("pair_id", F.col("phrase").alias("w"), F.col("n").alias("c"))
    for c in ("a", "b"):
        two = two.join(one.withColumnRenamed("w", c).withColumnRenamed("c", f"n_{c}"), ["pair_id", c])
        two = two.join(lexicon.select("pair_id", F.col("f").alias(c), F.col("e").alias(f"t_{c}")), ["pair_id", c], "left")
    seen = english.select("pair_id", F.col("phrase").alias("t"), F.col("n").alias("m"))
    for name, order in (("straight", ("t_a", "t_b")), ("swapped", ("t_b", "t_a"))):
        two = two.withColumn("t", F.concat(order[0], F.lit(" "), order[1])).join(seen, ["pair_id", "t"], "left").withColumn(name, F.coalesce("m", F.lit(0))).drop("t", "m")
    pmi = F.round(F.ln(F.col("n") * F.lit(float(total)) / (F.col("n_a") * F.col("n_b"))), 6)
    cover = (F.col("t_a").isNotNull().cast("int") + F.col("t_b").isNotNull().cast("int")) / 2.0
    return two.select("pair_id", "phrase", pmi.alias("pmi"), cover.alias("cover"), "straight", "swapped", ((F.col("straight") + F.col("swapped")) > 0).alias("compositional"))


COMPOSITION = ["association", "cover", "seen_straight", "seen_swapped"]


def word_by_word(table: DataFrame) -> DataFrame:
    """(pair_id, phrase, label) of two-word source phrases of a phrase table (pair_id, f, e, feats): 1 if the commonest
    translation is that of the two words, in either order.  These are the labels of ``skip_phrases``; they need bitext."""
    order = Window.partitionBy("pair_id", "f").orderBy(F.col("feats")["tm_ef"].desc(), "e")
    best = table.withColumn("r", F.row_number().over(order)).where("r = 1").select("pair_id", "f", "e")
    one = best.where("instr(f, ' ') = 0")
    two = best.withColumn("parts", F.split("f", " ")).where("size(parts) = 2").select("pair_id", "f", "e", F.col("parts")[0].alias("a"), F.col("parts")[1].alias("b"))
    for c in ("a", "b"):
        two = two.join(one.select("pair_id", F.col("f").alias(c), F.col("e").alias(f"t_{c}")), ["pair_id", c])
    either = F.col("e").isin(F.concat("t_a", F.lit(" "), "t_b"), F.concat("t_b", F.lit(" "), "t_a"))
    return two.select("pair_id", F.col("f").alias("phrase"), either.cast("int").alias("label"))


def composition_rows(features: DataFrame) -> DataFrame:
    """The predictor's inputs from ``composition_features``; null associations count 0."""
    return features.select("pair_id", "phrase", (F.coalesce("pmi", F.lit(0.0)) / 10.0).alias("association"), "cover", *[(F.ln(F.col(c) + 1.0) / 10.0).alias(f"seen_{c}") for c in ("straight", "swapped")])


def skip_phrases(rows: DataFrame, weights: dict[str, dict[str, float]], least: float = 0.5) -> DataFrame:
    """(pair_id, phrase, p, skip): phrases whose word-by-word translation is likely right need no induced translation."""
    return rows.select("pair_id", "phrase", (1 / (1 + F.exp(-linear(weights)))).alias("p")).withColumn("skip", F.col("p") >= least)
