"""Word signatures over comparable corpora and the similarities between them.

A signature is long: one row per non-zero (pair_id, word, key, c), with ``unit`` = c over the word's norm.  Words are cut
to the kept vocabulary before any signature is counted, and a kernel is an equi-join on the key and a sum.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexbridge.functions.text import edit_norm, romanize

# Direction of each signal: 1 where a higher value is better.
SIGNALS = {"crawl_context": 1, "crawl_time": 1, "ency_context": 1, "ency_topic": 1, "edit": -1, "freq": -1}


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """``df`` dealt by ``keys`` into as many partitions as the session has for shuffles.

    Adaptive execution sizes partitions by the bytes that come in; before a join that multiplies rows a number that is
    given stays, so that the work is spread and not only its small input.
    """
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *keys)


def vocabulary(side: DataFrame) -> DataFrame:
    """(pair_id, word, n, rel): counts, and shares of the side's tokens."""
    counts = side.select("pair_id", F.explode("ws").alias("word")).groupBy("pair_id", "word").agg(F.count("*").alias("n"))
    totals = side.groupBy("pair_id").agg(F.sum(F.size("ws")).alias("_all"))  # a row a pair
    return counts.join(F.broadcast(totals), "pair_id").select("pair_id", "word", "n", (F.col("n") / F.col("_all")).alias("rel"))


def source_words(vocab: DataFrame, dictionary: DataFrame, min_count: int = 3, cap: int = 8000) -> DataFrame:
    """Words seen often enough that have a translation, at most ``cap`` a pair, with their third of the split."""
    some = vocab.where(F.col("n") >= min_count).join(dictionary.select("pair_id", F.col("f").alias("word")).distinct(), ["pair_id", "word"], "left_semi")
    turn = Window.partitionBy("pair_id").orderBy(F.md5(F.concat(F.lit("v1"), "word")), "word")
    some = some.withColumn("_r", F.row_number().over(turn)).where(F.col("_r") <= cap)
    third = F.ntile(3).over(turn)
    return some.select("pair_id", F.col("word").alias("f"), "n", "rel", F.element_at(F.array(F.lit("train"), F.lit("dev"), F.lit("test")), third).alias("part"))


def candidates(vocab: DataFrame, min_count: int = 5) -> DataFrame:
    return vocab.where(F.col("n") >= min_count).select("pair_id", F.col("word").alias("e"), "n", "rel")


def _unit(signature: DataFrame) -> DataFrame:
    norm = F.sqrt(F.sum(F.col("c") * F.col("c")).over(Window.partitionBy("pair_id", "word")))
    return signature.withColumn("unit", F.col("c") / norm)


def _kept(side: DataFrame, keep: DataFrame, corpus: str) -> DataFrame:
    words = side.where(F.col("corpus") == corpus).select("pair_id", "doc_id", "line_no", F.explode("ws").alias("word"))
    return words.join(keep, ["pair_id", "word"], "left_semi")


def topic_signature(side: DataFrame, keep: DataFrame, linked: DataFrame) -> DataFrame:
    """Counts of kept words on each linked encyclopedia page; ``linked`` has the (pair_id, doc_id) on both sides."""
    rows = _kept(side, keep, "ency").join(linked, ["pair_id", "doc_id"], "left_semi")
    return _unit(rows.groupBy("pair_id", "word", F.col("doc_id").cast("string").alias("key")).agg(F.count("*").cast("double").alias("c")))


def temporal_signature(side: DataFrame, keep: DataFrame, days: DataFrame, grain: str = "day") -> DataFrame:
    """Counts of kept words on each day (or week) of dated crawl documents."""
    key = F.col("day").cast("string") if grain == "day" else F.date_trunc(grain, "day").cast("date").cast("string")
    rows = _kept(side, keep, "crawl").join(days, "doc_id")
    return _unit(rows.groupBy("pair_id", "word", key.alias("key")).agg(F.count("*").cast("double").alias("c")))


def context_counts(side: DataFrame, keep: DataFrame, corpus: str, window: int = 2, keys: DataFrame | None = None) -> DataFrame:
    """(pair_id, word, key, c): neighbours of kept words within ``window`` words of the same line.

    Other neighbours than ``keys`` (pair_id, key), at most a few thousand a pair, are left out before anything is shuffled.
    """
    rows = side.where(F.col("corpus") == corpus).select("pair_id", "ws", F.posexplode("ws").alias("pos", "word"))
    offsets = [F.get("ws", F.col("pos") + d) for d in range(-window, window + 1) if d]
    rows = rows.select("pair_id", "word", F.explode(F.array(*offsets)).alias("key")).where("key is not null")
    if keys is not None:
        rows = rows.join(F.broadcast(keys), ["pair_id", "key"], "left_semi")
    return rows.groupBy("pair_id", "word", "key").agg(F.count("*").cast("double").alias("c")).join(keep, ["pair_id", "word"], "left_semi")


def project_context(counts: DataFrame, seed: DataFrame) -> DataFrame:
    """Source neighbours replaced by their translations in ``seed`` (pair_id, f, e); counts are split evenly."""
    split = seed.withColumn("share", 1.0 / F.count("*").over(Window.partitionBy("pair_id", "f"))).withColumnRenamed("f", "key")
    return counts.join(split, ["pair_id", "key"]).groupBy("pair_id", "word", F.col("e").alias("key")).agg(F.sum(F.col("c") * F.col("share")).alias("c"))


def context_signatures(source: DataFrame, english: DataFrame, keep_f: DataFrame, keep_e: DataFrame, seed: DataFrame, corpus: str, window: int = 2) -> tuple[DataFrame, DataFrame]:
    keys = lambda side: seed.select("pair_id", F.col(side).alias("key")).distinct()
    return _unit(project_context(context_counts(source, keep_f, corpus, window, keys("f")), seed)), _unit(context_counts(english, keep_e, corpus, window, keys("e")))


def sparse_cosine(a: DataFrame, b: DataFrame, metric: str = "cosine") -> DataFrame:
    """(pair_id, f, e, score) of all pairs with a common key."""
    x = a.select("pair_id", F.col("word").alias("f"), "key", F.col("unit").alias("x"), F.col("c").alias("cx"))
    y = b.select("pair_id", F.col("word").alias("e"), "key", F.col("unit").alias("y"), F.col("c").alias("cy"))
    both = spread(x, "pair_id", "key").join(spread(y, "pair_id", "key"), ["pair_id", "key"])
    if metric == "cosine":
        out = both.groupBy("pair_id", "f", "e").agg(F.sum(F.col("x") * F.col("y")).alias("score"))
    else:
        shared = both.groupBy("pair_id", "f", "e").agg(F.sum(F.least("cx", "cy")).alias("m"))
        nx = a.groupBy("pair_id", F.col("word").alias("f")).agg(F.sum("c").alias("nx"))
        ny = b.groupBy("pair_id", F.col("word").alias("e")).agg(F.sum("c").alias("ny"))
        value = {"jaccard": F.col("m") / (F.col("nx") + F.col("ny") - F.col("m")), "dice": 2 * F.col("m") / (F.col("nx") + F.col("ny"))}[metric]
        out = shared.join(nx, ["pair_id", "f"]).join(ny, ["pair_id", "e"]).select("pair_id", "f", "e", value.alias("score"))
    return out.select("pair_id", "f", "e", F.round("score", 6).alias("score")).where("score > 0")


def weigh_idf(signature: DataFrame) -> DataFrame:
    """The signature with counts times the log of the number of words over the number that have the key."""
    words = signature.select("pair_id", "word").distinct().groupBy("pair_id").agg(F.count("*").alias("_n"))
    held = signature.groupBy("pair_id", "key").agg(F.count("*").alias("_d"))
    return _unit(signature.join(held, ["pair_id", "key"]).join(F.broadcast(words), "pair_id").select("pair_id", "word", "key", (F.col("c") * F.ln(F.col("_n") / F.col("_d"))).alias("c")))


def spelled_pairs(source: DataFrame, english: DataFrame) -> DataFrame:
    """(pair_id, f, e, edit, freq) of every source word with every candidate.

    The source words are at most a few thousand a pair (see ``source_words``), so they are the broadcast side.
    """
    f = F.broadcast(source.select("pair_id", "f", F.col("rel").alias("rf"), romanize(F.col("f")).alias("rom")))
    both = spread(english.select("pair_id", "e", F.col("rel").alias("re")), "pair_id", "e").join(f, "pair_id")
    return both.select("pair_id", "f", "e", F.round(edit_norm(F.col("rom"), F.col("e")), 6).alias("edit"), F.round(F.abs(F.ln("rf") - F.ln("re")), 6).alias("freq"))


def top_lists(scored: DataFrame, direction: int, n: int = 1000) -> DataFrame:
    """(pair_id, f, e, score, rank): places 1 to n of each source word's list; equal scores share a place."""
    order = F.col("score").desc() if direction > 0 else F.col("score").asc()
    return scored.withColumn("rank", F.rank().over(Window.partitionBy("pair_id", "f").orderBy(order))).where(F.col("rank") <= n)


def top_edit(source: DataFrame, english: DataFrame, n: int = 1000) -> DataFrame:
    """The lists of the spelling signal, as ``top_lists`` gives them, without sorting all pairs of words.

    A word's distances take few values, so they are counted first: a value's place is one more than the pairs with
    smaller values, and only pairs of values within the first ``n`` places are kept.
    """
    pairs = spelled_pairs(source, english).select("pair_id", "f", F.col("edit").alias("score"))
    held = pairs.groupBy("pair_id", "f", "score").agg(F.count("*").alias("m"))
    upto = F.sum("m").over(Window.partitionBy("pair_id", "f").orderBy("score"))
    places = held.withColumn("rank", (upto - F.col("m") + 1).cast("int")).where(F.col("rank") <= n)
    places = places.groupBy("pair_id", "f").agg(F.map_from_entries(F.collect_list(F.struct("score", "rank"))).alias("_places"))  # a short map a source word
    both = spread(english.select("pair_id", "e"), "pair_id", "e").join(F.broadcast(source.select("pair_id", "f", romanize(F.col("f")).alias("_rom")).join(places, ["pair_id", "f"])), "pair_id")
    scored = both.select("pair_id", "f", "e", F.round(edit_norm(F.col("_rom"), F.col("e")), 6).alias("score"), "_places")
    return scored.select("pair_id", "f", "e", "score", F.try_element_at("_places", "score").alias("rank")).where("rank is not null")


def near_spellings(source: DataFrame, english: DataFrame, most: float = 0.5, q: int = 2) -> DataFrame:
    """(pair_id, f, e, edit) of all pairs with a normalised edit distance of ``most`` or less, without comparing all pairs.

    Strings of lengths m and n at distance k have |m - n| <= k, and an edit touches ``q`` of a string's q-grams at most.
    So with all q-grams in one order, rare ones first, the first ``k * q + 1`` of both have one in common, or one string
    has no more than that; k is the most that the normalised limit leaves for a pair.  Shared grams and lengths are the
    join key, and candidates are verified.
    """
    padded = lambda c: F.concat(F.lit("#" * (q - 1)), F.col(c), F.lit("$" * (q - 1)))
    # a gram counts once per repetition: "aaa" has aa-1 and aa-2
    grams = lambda c: F.expr(f"transform(sequence(1, length({c}) - {q - 1}), i -> substring({c}, i, {q}))")
    f = source.select("pair_id", "f", romanize(F.col("f")).alias("s")).distinct()
    e = english.select("pair_id", "e", F.col("e").alias("s")).distinct()
    sides = []
    for side, name in ((f, "f"), (e, "e")):
        cut = side.withColumn("p", padded("s")).withColumn("n", F.length("s")).withColumn("ln", F.length(name))
        sides.append(cut.select("pair_id", name, "s", "n", "ln", F.explode(grams("p")).alias("g")).withColumn("t", F.row_number().over(Window.partitionBy("pair_id", name, "g").orderBy("g"))).withColumn("g", F.concat("g", F.lit("-"), F.col("t").cast("string"))).drop("t"))
    counts = sides[0].select("pair_id", "g").unionByName(sides[1].select("pair_id", "g")).groupBy("pair_id", "g").agg(F.count("*").alias("_n"))
    # the longest partner of a string of length n within the limit has (1 + most / 2) / (1 - most / 2) times its letters
    stretch = (1 + most / 2) / (1 - most / 2)
    keyed = []
    for rows, name in zip(sides, ("f", "e"), strict=True):
        order = F.row_number().over(Window.partitionBy("pair_id", name).orderBy("_n", "g"))
        k = F.floor(F.col("ln") * (1 + stretch) / 2 * most + 1e-9)
        kept = rows.join(counts, ["pair_id", "g"]).withColumn("r", order).where(F.col("r") <= k * q + 1)
        keyed.append(kept.select("pair_id", "g", name, F.col("s").alias(f"s{name}"), F.col("n").alias(f"n{name}"), F.col("ln").alias(f"l{name}")))
    both = keyed[0].join(keyed[1], ["pair_id", "g"]).where(F.abs(F.col("nf") - F.col("ne")) <= most * (F.col("lf") + F.col("le")) / 2 + 1e-9)
    pairs = both.select("pair_id", "f", "e", "sf").distinct()
    return pairs.withColumn("edit", F.round(edit_norm(F.col("sf"), F.col("e")), 6)).where(F.col("edit") <= most).select("pair_id", "f", "e", "edit")


def top_freq(source: DataFrame, english: DataFrame, n: int = 1000) -> DataFrame:
    """The lists of the frequency signal, as ``top_lists`` gives them, without comparing words with words.

    The gap depends on two frequencies only, and words of one count share theirs.  So distinct frequencies are ranked,
    a place counting the candidates that are strictly nearer, and only frequencies within the first n become words.
    """
    f = source.select("pair_id", F.col("rel").alias("rf")).distinct()
    e = english.groupBy("pair_id", F.col("rel").alias("re")).agg(F.count("*").alias("m"))
    gap = F.round(F.abs(F.ln("rf") - F.ln("re")), 6)
    near = f.join(e, "pair_id").select("pair_id", "rf", "re", "m", gap.alias("score"))
    upto = F.sum("m").over(Window.partitionBy("pair_id", "rf").orderBy("score").rangeBetween(Window.unboundedPreceding, 0))
    here = F.sum("m").over(Window.partitionBy("pair_id", "rf", "score"))
    kept = near.withColumn("rank", (upto - here + 1).cast("int")).where(F.col("rank") <= n)
    words = kept.join(english.select("pair_id", "e", F.col("rel").alias("re")), ["pair_id", "re"])
    return words.join(source.select("pair_id", "f", F.col("rel").alias("rf")), ["pair_id", "rf"]).select("pair_id", "f", "e", "score", "rank")
