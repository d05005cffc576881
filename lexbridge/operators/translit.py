"""Transliteration: name pairs from linked pages, a character model, k-best spelling, and when to use it.

The character table and the word model have the size of alphabets, not of corpora, and are broadcast.
"""

from __future__ import annotations

import math
from collections import defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexbridge.functions.text import is_capital
from lexbridge.operators import signals as S
from lexbridge.operators.learn import linear


def mine_name_pairs(pages: DataFrame) -> DataFrame:
    """(f, e, n) from linked titles (f_title, e_title as word arrays) of the same number of words, word by word."""
    same = pages.where(F.size("f_title") == F.size("e_title"))
    return same.select(F.explode(F.arrays_zip(F.col("f_title").alias("f"), F.col("e_title").alias("e"))).alias("x")).select(F.col("x.f").alias("f"), F.col("x.e").alias("e")).groupBy("f", "e").agg(F.count("*").alias("n"))


OPS = ((1, 1), (1, 0), (0, 1), (2, 1), (1, 2))


def expected_counts(f: str, e: str, table: dict[tuple[str, str], float]) -> tuple[dict[tuple[str, str], float], float]:
    """Forward-backward over edit operations: expected uses of each (source unit, target unit), and the log likelihood."""
    n, m = len(f), len(e)
    p = lambda a, b: table.get((a, b), 1e-6)
    ahead, back = np.zeros((n + 1, m + 1)), np.zeros((n + 1, m + 1))
    ahead[0, 0] = back[n, m] = 1.0
    for i in range(n + 1):
        for j in range(m + 1):
            for a, b in OPS:
                if i >= a and j >= b:
                    ahead[i, j] += ahead[i - a, j - b] * p(f[i - a : i], e[j - b : j])
    for i in range(n, -1, -1):
        for j in range(m, -1, -1):
            for a, b in OPS:
                if i + a <= n and j + b <= m:
                    back[i, j] += back[i + a, j + b] * p(f[i : i + a], e[j : j + b])
    total = ahead[n, m]
    out: dict[tuple[str, str], float] = defaultdict(float)
    if total > 0:
        for i in range(n + 1):
            for j in range(m + 1):
                for a, b in OPS:
                    if i + a <= n and j + b <= m and ahead[i, j] and back[i + a, j + b]:
                        unit = (f[i : i + a], e[j : j + b])
                        out[unit] += ahead[i, j] * p(*unit) * back[i + a, j + b] / total
    return out, math.log(total) if total > 0 else -1e9


def _first_table(f: str, e: str) -> dict[tuple[str, str], float]:
    """The first round's guess: one letter for one letter is likelier than other units."""
    units = {(f[i : i + a], e[j : j + b]) for i in range(len(f) + 1) for j in range(len(e) + 1) for a, b in OPS if i + a <= len(f) and j + b <= len(e)}
    return {u: 0.1 if len(u[0]) == len(u[1]) == 1 else 0.01 for u in units}


def fit_char_model(pairs: DataFrame, iters: int = 6) -> tuple[dict[tuple[str, str], float], list[float]]:
    """Joint unit probabilities p(source, target) by EM over (f, e, n), and the log likelihood of each round."""
    spark = pairs.sparkSession
    table: dict[tuple[str, str], float] = {}
    history = []
    pairs = pairs.persist()
    for turn in range(iters):
        shared = spark.sparkContext.broadcast((turn, table))

        def run(frames, shared=shared):
            turn, table = shared.value
            for pdf in frames:
                out: dict[tuple[str, str], float] = defaultdict(float)
                for f, e, n in pdf[["f", "e", "n"]].itertuples(index=False):
                    start = table if turn else _first_table(f, e)
                    counts, value = expected_counts(f, e, start)
                    out["", ""] += n * value
                    for unit, c in counts.items():
                        out[unit] += n * c
                yield pd.DataFrame([(*u, c) for u, c in out.items()], columns=["s", "t", "c"])

        counts = pairs.mapInPandas(run, "s string, t string, c double").groupBy("s", "t").agg(F.sum("c").alias("c")).collect()
        history.append(sum(r["c"] for r in counts if not r["s"] and not r["t"]))
        grand = sum(r["c"] for r in counts if r["s"] or r["t"])
        table = {(r["s"], r["t"]): r["c"] / grand for r in counts if (r["s"] or r["t"]) and r["c"] > 1e-9}
    pairs.unpersist()
    return table, history


def char_lm(words: DataFrame, n: int = 3) -> DataFrame:
    """(gram, n) of character n-grams of (word, n), with marks at both ends."""
    padded = words.select(F.concat(F.lit("^" * (n - 1)), "word", F.lit("$")).alias("w"), F.col("n").alias("k"))
    return padded.select(F.explode(F.transform(F.sequence(F.lit(1), F.length("w") - (n - 1)), lambda i: F.substr("w", i, F.lit(n)))).alias("gram"), "k").groupBy("gram").agg(F.sum("k").alias("n"))


def spell(word: str, table: dict[str, list[tuple[str, float]]], lm: dict[str, float], k: int = 5, beam: int = 20) -> list[tuple[str, float]]:
    """The k best spellings of ``word``: unit log probabilities and a character trigram model."""
    states = [{("^^", ""): 0.0}] + [{} for _ in word]
    for i in range(len(word)):
        for (tail, text), value in sorted(states[i].items(), key=lambda x: -x[1])[:beam]:
            for a in (1, 2):
                for t, p in table.get(word[i : i + a], ())[:8] if i + a <= len(word) else ():
                    new, q, s = value + math.log(p), tail, text
                    for c in t:
                        new += 0.5 * lm.get(q + c, -8.0)
                        q, s = (q + c)[-2:], s + c
                    if new > states[i + a].get((q, s), -1e9):
                        states[i + a][q, s] = new
    best: dict[str, float] = {}
    for (tail, text), value in states[-1].items():
        best[text] = max(best.get(text, -1e9), value + 0.5 * lm.get(tail + "$", -8.0))
    return sorted(best.items(), key=lambda x: (-x[1], x[0]))[:k]


def transliterate(words: DataFrame, table: dict[tuple[str, str], float], lm_rows: DataFrame, k: int = 5) -> DataFrame:
    """(f, hyp, rank, score) of each word of (f)."""
    grouped: dict[str, list[tuple[str, float]]] = defaultdict(list)
    for (s, t), p in table.items():
        if s:
            grouped[s].append((t, p))
    for s, found in grouped.items():
        total = sum(p for _, p in found)
        grouped[s] = sorted(((t, p / total) for t, p in found), key=lambda x: -x[1])
    counts = {r["gram"]: r["n"] for r in lm_rows.collect()}  # trigrams of an alphabet
    heads: dict[str, float] = defaultdict(float)
    for g, n in counts.items():
        heads[g[:2]] += n
    shared = words.sparkSession.sparkContext.broadcast((dict(grouped), {g: math.log(n / heads[g[:2]]) for g, n in counts.items()}))

    def run(frames):
        table, lm = shared.value
        for pdf in frames:
            yield pd.DataFrame([(f, h, r, s) for f in pdf["f"] for r, (h, s) in enumerate(spell(f, table, lm, k), 1)], columns=["f", "hyp", "rank", "score"])

    return words.select("f").mapInPandas(run, "f string, hyp string, rank int, score double")


def match_vocabulary(hyps: DataFrame, vocab: DataFrame) -> DataFrame:
    """Hypotheses that are words of (word), exactly or one edit away; near ones are found by deleting one character."""
    v = vocab.select(F.col("word").alias("e")).distinct()
    drops = lambda c: F.array_distinct(F.concat(F.array(c), F.transform(F.sequence(F.lit(1), F.length(c)), lambda i: F.concat(F.substr(c, F.lit(1), i - 1), F.substr(c, i + 1, F.length(c))))))
    a = hyps.select("f", "hyp", "rank", F.explode(drops(F.col("hyp"))).alias("d"))
    b = v.select("e", F.explode(drops(F.col("e"))).alias("d"))
    near = a.join(b, "d").select("f", "hyp", "rank", "e").distinct()
    return near.withColumn("edits", F.levenshtein("hyp", "e").cast("long")).where("edits <= 1")


def copy_through(words: DataFrame) -> DataFrame:
    """Unknown words of a roman script that are offered unchanged."""
    return words.where(F.col("f").rlike("^[a-z]+$")).select("f", F.col("f").alias("e"))


def switch_features(words: DataFrame, text: DataFrame) -> DataFrame:
    """(f, capital, length, n): how often a word is capitalised in running text, its length and its frequency."""
    seen = text.select(F.explode(F.regexp_extract_all("text", F.lit(r"\p{L}+"), F.lit(0))).alias("w")).select(F.lower("w").alias("f"), is_capital(F.col("w")).cast("double").alias("c"))
    counted = seen.join(words.select("f").distinct(), "f", "left_semi").groupBy("f").agg(F.round(F.avg("c"), 6).alias("capital"), F.count("*").alias("n"))
    return counted.select("f", "capital", F.length("f").cast("long").alias("length"), "n")


SWITCH = ["length", "log_n", "near", "nothing_near"]


def switch_rows(words: DataFrame, english: DataFrame) -> DataFrame:
    """Features of (pair_id, f, n) that need no tagger and no translation: length, log frequency, and the least spelling
    distance to any English word (pair_id, e); words with nothing near have distance 1 and a mark."""
    least = S.near_spellings(words, english).groupBy("pair_id", "f").agg(F.min("edit").alias("edit"))
    rows = words.select("pair_id", "f", "n").join(least, ["pair_id", "f"], "left")
    return rows.select("pair_id", "f", (F.length("f") / 10.0).alias("length"), (F.ln("n") / 10.0).alias("log_n"), F.coalesce("edit", F.lit(1.0)).alias("near"), F.col("edit").isNull().cast("double").alias("nothing_near"))


def predict_switch(rows: DataFrame, weights: dict[str, dict[str, float]]) -> DataFrame:
    """``rows`` with the probability ``p`` that a word is transliterated, and the decision at a half."""
    return rows.withColumn("p", 1 / (1 + F.exp(-linear(weights)))).withColumn("transliterate", F.col("p") >= 0.5)
