"""Pairs of words by blocks: no row for every pair is shuffled, and results are those of the plain joins and windows."""

import random
from types import SimpleNamespace

import numpy as np
from pyspark.sql import functions as F

from lexbridge.operators import blocks
from lexbridge.operators import lexicon as L
from lexbridge.operators import signals as S


def _distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a):
        last, row[0] = row[0], i + 1
        for j, y in enumerate(b):
            last, row[j + 1] = row[j + 1], min(row[j + 1] + 1, row[j] + 1, last + (x != y))
    return row[-1]


def test_edit_distances_of_many_words_at_once():
    rng = random.Random(4)
    words = ["".join(rng.choice("abcdé") for _ in range(rng.choice([1, 3, 7, 16, 17, 33, 64, 65, 80]))) for _ in range(60)]
    many = blocks.Spelled(words)
    for word in [*words[:30], "z", "zé" * 40]:
        assert many.distances(word).tolist() == [_distance(word, w) for w in words]
    assert blocks.Spelled([]).distances("abc").tolist() == []


def test_first_places_keep_ties():
    at, rank = blocks.first_places(np.array([3.0, 1.0, 2.0, 2.0, 2.0, 5.0]), 2)
    assert at.tolist() == [1, 2, 3, 4] and rank.tolist() == [1, 2, 2, 2]


def _signature(spark, side, seed, pairs="pq"):
    rng = random.Random(seed)
    rows = {(p, f"{side}{rng.randint(0, 30):02d}", str(rng.randint(0, 5))): float(rng.randint(1, 3)) for p in pairs for _ in range(60)}
    return S._unit(spark.createDataFrame([(*k, c) for k, c in rows.items()], "pair_id string, word string, key string, c double"))


def _rows(df, *order):
    return sorted(map(tuple, df.select(*order).collect()))


def test_cosine_by_blocks_equals_the_join(spark, monkeypatch):
    monkeypatch.setattr(blocks, "CELLS", 200)  # several blocks a pair
    a, b = _signature(spark, "f", 1), _signature(spark, "e", 2, "pqr")
    columns = ("pair_id", "f", "e", "score")
    assert _rows(blocks.cosine(a, b), *columns) == _rows(S.sparse_cosine(a, b), *columns)
    assert blocks.cosine(a.where("false"), b).count() == 0


def test_lists_by_blocks_equal_windows_over_all_pairs(spark, monkeypatch):
    monkeypatch.setattr(blocks, "CELLS", 200)
    rng = random.Random(6)
    names = lambda side, column: [(p, f"{side}{i:02d}", rng.choice([0.1, 0.2, 0.3])) for p in "pq" for i in range(31)]
    words = spark.createDataFrame(names("f", "f"), "pair_id string, f string, rel double")
    targets = spark.createDataFrame(names("e", "e"), "pair_id string, e string, rel double")
    dictionary = spark.createDataFrame([(p, f"f{i:02d}", f"e{j:02d}") for p in "pq" for i in range(0, 31, 2) for j in (i, i + 1) if j < 31], "pair_id string, f string, e string")
    sigs = {s: (_signature(spark, "f", 10 + i), _signature(spark, "e", 20 + i)) for i, s in enumerate(blocks.COSINES)}
    scores = {s: S.sparse_cosine(*sigs[s]) for s in sigs}
    spelled = S.spelled_pairs(words, targets)
    scores |= {s: spelled.select("pair_id", "f", "e", F.col(s).alias("score")) for s in ("edit", "freq")}
    every = tuple(S.SIGNALS)
    lists = L.ranked_lists({s: scores[s] for s in every}, 5).cache()
    packed = blocks.lists(words, targets, sigs, every, (5, 2)).cache()
    columns = ("pair_id", "f", "e", "score", "position")
    for n in (5, 2):
        assert _rows(L.block_fusion(packed.where(F.col("n") == n)), *columns) == _rows(L.fusion(lists.where(F.col("rank") <= n), 6), *columns)
    ranked, five = L.fusion(lists, 6), packed.where("n = 5")
    assert _rows(L.gold_rank_report(L.block_first_right(five, words, dictionary), words, dictionary), "pair_id", "n", "mrr", "reachable") == _rows(L.gold_rank_report(ranked, words, dictionary), "pair_id", "n", "mrr", "reachable")
    assert _rows(L.block_fusion(blocks.lists(words, targets, sigs, every, 5, most=3)), *columns) == _rows(ranked.where("position <= 3"), *columns)
    w = SimpleNamespace(targets=targets, dictionary=dictionary)
    wide = L.block_features(blocks.lists(words, targets, sigs, every, 5, wide=True), w, words)
    assert _rows(wide, *wide.columns) == _rows(L.features(lists, w, words), *wide.columns)


def test_neighbours_are_cut_before_they_are_counted(spark):
    side = spark.createDataFrame([("p", "ency", ["a", "b", "c", "d"])], "pair_id string, corpus string, ws array<string>")
    keep, keys = (spark.createDataFrame([("p", x)], f"pair_id string, {c} string") for x, c in (("b", "word"), ("c", "key")))
    counts = S.context_counts(side, keep, "ency", 2, keys)
    assert _rows(counts, *counts.columns) == [("p", "b", "c", 1.0)]
