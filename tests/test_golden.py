"""Hand-computed rows: signals, ranks, phrases, BLEU, learners."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from lexbridge.functions.text import edit_norm
from lexbridge.operators import learn, mt
from lexbridge.operators import lexicon as L
from lexbridge.operators import phrases as P
from lexbridge.operators import signals as S
from lexbridge.operators import translit as T
from lexbridge.operators import vectors as V


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_edit_distance_over_mean_length(spark):
    df = spark.createDataFrame([("anna", "anna"), ("kot", "cat"), ("ab", "abcd")], "a string, b string")
    assert [r[0] for r in df.select(edit_norm(F.col("a"), F.col("b"))).collect()] == pytest.approx([0, 2 / 3, 2 / 3])


def test_cosine_of_two_signatures(spark):
    sig = lambda word, cells: S._unit(spark.createDataFrame([("p", word, k, float(c)) for k, c in cells], "pair_id string, word string, key string, c double"))
    assert rows(S.sparse_cosine(sig("f", [("a", 3), ("b", 4)]), sig("e", [("a", 4), ("c", 3)]))) == [("p", "f", "e", 0.48)]


def test_fusion_counts_absent_lists_as_zero(spark):
    lists = spark.createDataFrame([("p", "f", "e", "edit", 1)], "pair_id string, f string, e string, signal string, rank int")
    assert L.fusion(lists, 2).first()["score"] == 0.5


def test_context_window_and_line_borders(spark):
    side = spark.createDataFrame([("p", 1, "ency", 0, list("abcd"))], "pair_id string, doc_id long, corpus string, line_no int, ws array<string>")
    keep = spark.createDataFrame([("p", "b")], "pair_id string, word string")
    assert rows(S.context_counts(side, keep, "ency")) == [("p", "b", k, 1.0) for k in "acd"]


def test_topk_accuracy_counts_words_without_candidates(spark):
    ranked = spark.createDataFrame([("p", "f1", "x", 10), ("p", "f2", "y", 11)], "pair_id string, f string, e string, position long")
    words = spark.createDataFrame([("p", "f1"), ("p", "f2"), ("p", "f3"), ("p", "f4")], "pair_id string, f string")
    truth = spark.createDataFrame([("p", "f1", "x"), ("p", "f2", "y")], "pair_id string, f string, e string")
    assert rows(L.topk_accuracy(ranked, words, truth)) == [("p", 4, 0.0, 0.25)]


def test_consistent_phrases():
    found = lambda nf, ne, links: {(a, b, c, d) for a, b, c, d in mt.consistent(nf, ne, links)}
    assert found(2, 2, [(0, 1), (1, 0)]) == {(0, 0, 1, 1), (1, 1, 0, 0), (0, 1, 0, 1)}
    assert found(2, 1, [(0, 0)]) == {(0, 0, 0, 0), (0, 1, 0, 0)}


def test_consistent_phrases_against_brute_force():
    rng = random.Random(3)
    for _ in range(60):
        nf, ne = rng.randint(1, 6), rng.randint(1, 6)
        links = sorted({(rng.randrange(nf), rng.randrange(ne)) for _ in range(rng.randint(0, 6))})
        brute = set()
        for a in range(nf):
            for b in range(a, min(nf, a + 4)):
                for c in range(ne):
                    for d in range(c, min(ne, c + 4)):
                        inner = [(i, j) for i, j in links if a <= i <= b and c <= j <= d]
                        if inner and all((a <= i <= b) == (c <= j <= d) for i, j in links):
                            brute.add((a, b, c, d))
        assert set(mt.consistent(nf, ne, links, 4)) == brute


def test_grow_keeps_the_intersection():
    assert mt.grow({(0, 0)}, {(0, 0), (1, 1), (3, 3)}) == [(0, 0), (1, 1)]


def test_bleu(spark):
    schema = "pair_id string, sent_id string, hyp array<string>, ref array<string>"
    same = [("p", "1", list("abcde"), list("abcde"))]
    assert mt.bleu(spark.createDataFrame(same, schema)).first()["bleu"] == pytest.approx(100)
    short = [("p", "1", list("abcd"), list("abcde"))]
    assert mt.bleu(spark.createDataFrame(short, schema)).first()["bleu"] == pytest.approx(100 * math.exp(1 - 5 / 4), abs=1e-3)
    clipped = mt._counted(spark.createDataFrame([("p", "1", ["the"] * 3, ["the", "cat"])], schema), "hyp", 1, "h")
    assert clipped.first()["h"] == 3


def test_em_round_splits_evenly_over_uniform_table(spark):
    bitext = spark.createDataFrame([("p", "1", ["x"], ["p", "q"])], "pair_id string, sent_id string, f array<string>, e array<string>")
    table = {(r["f"], r["e"]): r["p"] for r in mt.em_round(mt.word_pairs(bitext), None).collect()}
    assert table["x", "p"] == table["x", "q"] == 0.5


def test_alignment_finds_the_dictionary(spark):
    data = [(f"{i}", a, b) for i, (a, b) in enumerate([("das haus", "the house"), ("das buch", "the book"), ("ein buch", "a book")])]
    bitext = spark.createDataFrame([("p", i, a.split(), b.split()) for i, a, b in data], "pair_id string, sent_id string, f array<string>, e array<string>")
    table, _ = mt.align_em(bitext, 8)
    best = {r["f"]: r["e"] for r in table.orderBy("p").collect()}
    assert best["haus"] == "house" and best["buch"] == "book" and best["das"] == "the"


def test_phrase_probabilities_sum_to_one(spark):
    found = spark.createDataFrame([("p", "x", "a", "0-0", 3), ("p", "x", "b", "0-0", 1), ("p", "y", "a", "0-0", 1)], "pair_id string, f string, e string, links string, n long")
    probs = mt.phrase_probs(found)
    assert all(abs(r[1] - 1) < 1e-9 for r in probs.groupBy("f").agg(F.sum("p_ef")).collect())
    assert all(abs(r[1] - 1) < 1e-9 for r in probs.groupBy("e").agg(F.sum("p_fe")).collect())


def test_language_model_sums_to_one():
    lm = mt.LanguageModel({"<s>": 2, "a": 3, "b": 1, "</s>": 2, "<s> a": 2, "a b": 1, "a </s>": 1, "b a": 1, "<s> a b": 1, "<s> a </s>": 1, "a b a": 1})
    for context in (("<s>", "a"), ("a", "b"), ("q", "z"), ("b", "a")):
        assert sum(math.exp(lm.log_prob(*context, w)) for w in ("a", "b", "</s>", "<unk>")) == pytest.approx(1)


def test_search_matches_full_enumeration():
    rng = random.Random(5)
    lm = mt.LanguageModel({"<s>": 2, "a": 3, "b": 2, "c": 1, "</s>": 2, "<s> a": 2, "a b": 2, "b c": 1, "c </s>": 1, "b </s>": 1})
    words = ["x", "y", "z"]
    options = {(i, j): [((rng.choice("abc"),), {"tm_ef": -rng.random()}) for _ in range(2)] for i in range(3) for j in range(i + 1, min(3, i + 2) + 1)}
    weights = {"tm_ef": 1.0, "lm": 0.7, "words": 0.1, "phrases": 0.2, "distortion": 0.3}
    best = mt.search(words, options, lm, weights, beam=500, distortion=9)[0][0]

    def every(mask, last, context, value):
        if mask == 7:
            yield value + 0.7 * lm.log_prob(*context, "</s>")
            return
        for (a, b), found in options.items():
            span = ((1 << (b - a)) - 1) << a
            if not mask & span:
                for e, feats in found:
                    x, y, gain = *context, feats["tm_ef"] + 0.2 - 0.3 * abs(a - last)
                    for w in e:
                        gain += 0.7 * lm.log_prob(x, y, w) + 0.1
                        x, y = y, w
                    yield from every(mask | span, b, (x, y), value + gain)

    assert best == pytest.approx(max(every(0, 0, ("<s>", "<s>"), 0.0)))


def test_augment_changes_no_row_of_the_table(spark):
    table = spark.createDataFrame([("p", "x", "a", "0-0", {"tm_ef": -1.0})], "pair_id string, f string, e string, links string, feats map<string,double>")
    lexicon = spark.createDataFrame([("p", "x", "a", 1), ("p", "y", "b", 1), ("p", "y", "c", 2)], "pair_id string, f string, e string, position long")
    out = mt.augment(table, lexicon, spark.createDataFrame([("p", "x"), ("p", "y")], "pair_id string, f string"), 1)
    assert sorted((r["f"], r["e"], "is_induced" in r["feats"]) for r in out.collect()) == [("x", "a", False), ("y", "b", True)]


def test_lexical_mean_over_links(spark):
    pairs = spark.createDataFrame([("p", "x y", "a b", "0-0 1-1"), ("p", "z", "c", "")], "pair_id string, f string, e string, links string")
    words = spark.createDataFrame([("p", "x", "a", 0.2), ("p", "y", "b", 0.6)], "pair_id string, f string, e string, m double")
    assert sorted((r["f"], r["n_links"], r["lex_m"]) for r in P.lexical_scores(pairs, words, ["m"]).collect()) == [("x y", 2, 0.4), ("z", 0, None)]


def test_learners_come_near_the_closed_form():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(80, 4))
    y = (x @ np.array([1.0, -0.5, 0.0, 0.2]) > 0).astype(float)
    loss = lambda w: float(np.mean((x @ w[:-1] + w[-1] - y) ** 2))
    best = loss(learn.normal_equations(x, y))
    for update in ("plain", "adaptive", "scaled", "exact"):
        rate = 0.05 if update == "plain" else 0.5
        assert loss(learn.sgd(x, y, np.arange(80), update=update, rate=rate)) < 1.3 * best


def test_exact_step_never_passes_its_label():
    w = learn.sgd(np.array([[100.0]]), np.array([1.0]), np.arange(1), update="exact", passes=1, rate=1e6)
    assert 100 * w[0] + w[1] <= 1 + 1e-9


def test_character_model_likelihood_rises(spark):
    pairs = spark.createDataFrame([("abc", "xyz", 1), ("ab", "xy", 2), ("cab", "zxy", 1), ("bca", "yzx", 1)], "f string, e string, n long")
    table, history = T.fit_char_model(pairs, 5)
    assert all(b >= a - 1e-9 for a, b in zip(history[1:], history[2:], strict=False))
    lm = T.char_lm(spark.createDataFrame([("xyz", 2), ("zxy", 1)], "word string, n long"))
    first = T.transliterate(spark.createDataFrame([("cba",)], "f string"), table, lm).where("rank = 1").first()["hyp"]
    assert first == "zyx"


def test_composition_and_rotation(spark):
    vectors = spark.createDataFrame([("a", [1.0, 0.0]), ("b", [0.0, 1.0])], "word string, vec array<double>")
    out = V.compose(spark.createDataFrame([("a b",)], "phrase string"), vectors).first()["vec"]
    assert out == [0.5, 0.5]
    turn = np.array([[0.0, 1.0], [-1.0, 0.0]])
    x = np.random.default_rng(0).normal(size=(30, 2))
    pairs = spark.createDataFrame([(a.tolist(), (a @ turn).tolist()) for a in x], "x array<double>, y array<double>")
    assert np.allclose(V.orthogonal_map(pairs, 2), turn)


def test_additivity_of_gains(spark):
    from lexbridge.operators import measures

    rows_of = [("a", "base", 0, 10.0), ("a", "features", 0, 10.5), ("a", "words", 1, 10.25), ("a", "both", 1, 10.7), ("b", "base", 0, 12.0), ("b", "features", 0, 11.5), ("b", "words", 1, 13.0), ("b", "both", 1, 12.75)]
    grid = spark.createDataFrame(rows_of, "pair_id string, system string, k int, bleu double")
    out = {r["pair_id"]: (r["apart"], r["together"]) for r in measures.additivity(grid, "base", "features", "words", "both").collect()}
    assert out == {"a": (0.75, 0.7), "b": (0.5, 0.75)}
    assert measures.summary(spark.createDataFrame([("a", 0.2, 0.3), ("b", 0.4, 0.6)], "pair_id string, x double, y double"), "x", "y").first()["gain"] == pytest.approx(0.5)


def stepwise(x, y, loss, update, passes, rate=0.5):
    """The learner's update rules with plain numbers, one coordinate at a time."""
    import math

    n = len(x[0]) + 1
    w, squares, largest, t = [0.0] * n, [0.0] * n, [1e-12] * n, 0
    for _ in range(passes):
        for row, label in zip(x, y, strict=True):
            row, t = [*row, 1.0], t + 1
            guess = sum(a * b for a, b in zip(row, w, strict=True))
            sign = 1.0 if label > 0 else -1.0
            slope = guess - label if loss == "squared" else -sign / (1 + math.exp(sign * guess))
            if update == "plain":
                w = [a - rate / (1 + t) ** 0.5 * slope * b for a, b in zip(w, row, strict=True)]
                continue
            squares = [s + (slope * b) ** 2 for s, b in zip(squares, row, strict=True)]
            direction = [b / math.sqrt(max(s, 1e-12)) for b, s in zip(row, squares, strict=True)]
            if update != "adaptive":
                largest = [max(a, abs(b)) for a, b in zip(largest, row, strict=True)]
                direction = [d / a for d, a in zip(direction, largest, strict=True)]
            step = rate * slope
            reach = rate * sum(d * b for d, b in zip(direction, row, strict=True))
            if update == "exact" and loss == "squared":
                step *= (1 - math.exp(-reach)) / reach
            elif update == "exact":
                low, high, goal = sign * guess, sign * guess + reach, sign * guess + math.exp(sign * guess) + reach
                for _ in range(200):
                    mid = (low + high) / 2
                    low, high = (mid, high) if mid + math.exp(mid) < goal else (low, mid)
                step = -sign * rate * (low - sign * guess) / reach
            w = [a - step * d for a, d in zip(w, direction, strict=True)]
    return w


@pytest.mark.parametrize("loss", ["squared", "logistic"])
@pytest.mark.parametrize("update", ["plain", "adaptive", "scaled", "exact"])
def test_learner_against_plain_steps(loss, update):
    import numpy as np

    from lexbridge.operators import learn

    rng = np.random.default_rng(1)
    x, y = rng.random((12, 3)) * [1, 5, 0.1], rng.integers(0, 2, 12).astype(float)
    assert np.allclose(learn.sgd(x, y, np.arange(12), loss, update, 3), stepwise(x.tolist(), y.tolist(), loss, update, 3), atol=1e-6)
    masks = np.array([[1, 1, 1], [1, 0, 1], [0, 0, 1]], float)
    many = learn.sgd_many(x, y, masks, [loss == "logistic"] * 3, update, 3)
    for k, mask in enumerate(masks):
        own = mask > 0
        assert np.allclose(many[k][np.append(own, True)], stepwise(x[:, own].tolist(), y.tolist(), loss, update, 3), atol=1e-6) and not many[k][:-1][~own].any()


def test_trials_are_judged_like_ranked_lists(spark):
    import numpy as np
    from pyspark.sql import functions as F

    from lexbridge.operators import learn
    from lexbridge.operators import lexicon as L

    rng = np.random.default_rng(2)
    rows = [("p", f"f{i}", f"e{j}", *[float(v) for v in rng.integers(0, 4, 12)], 0, int(j == i)) for i in range(20) for j in range(i, i + 15)]
    listed = spark.createDataFrame(rows, ["pair_id", "f", "e", *L.FEATURES, "label"])
    words = spark.createDataFrame([("p", f"f{i}") for i in range(22)], "pair_id string, f string")
    truth = spark.createDataFrame([("p", f"f{i}", f"e{i}") for i in range(22)], "pair_id string, f string, e string")
    w = [float(v) for v in rng.integers(-2, 3, 14)]
    models = spark.createDataFrame([("p", "t", w)], learn.TRIALS)
    got = {r["k"]: r["accuracy"] for r in learn.trial_accuracy(words, learn.packed(listed), models, (1, 5)).collect()}
    ranked = learn.score(listed.withColumn("same_string", F.col("same_string").cast("double")), {"p": dict(zip([*L.FEATURES, "_constant"], w, strict=True))})
    want = L.topk_accuracy(ranked, words, truth, (1, 5)).first()
    assert (got[1], got[5]) == (want["top_1"], want["top_5"])


def test_near_spellings_find_all_pairs(spark):
    import random

    from lexbridge.operators import signals as S

    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abc") for _ in range(rng.randint(1, 8)))
    fs, es = sorted({word() for _ in range(60)}), sorted({word() for _ in range(60)})
    f = spark.createDataFrame([("p", x, 1, 0.1) for x in fs], "pair_id string, f string, n int, rel double")
    e = spark.createDataFrame([("p", x, 1, 0.1) for x in es], "pair_id string, e string, n int, rel double")
    every = S.spelled_pairs(f, e)
    for most in (0.2, 0.5):
        want = {(r["f"], r["e"], r["edit"]) for r in every.where(f"edit <= {most}").collect()}
        assert {(r["f"], r["e"], r["edit"]) for r in S.near_spellings(f, e, most).collect()} == want
    a, b = S.top_lists(every.select("pair_id", "f", "e", every["edit"].alias("score")), -1, 7), S.top_edit(f, e, 7)
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def test_tuner_prefers_the_feature_that_helps(spark):
    from lexbridge.operators import mt

    dev = spark.createDataFrame([("p|s", f"{i}", ["x", "y"], ["a", "b"]) for i in range(6)], "pair_id string, sent_id string, f array<string>, e array<string>")
    feats = lambda good: {"tm_ef": -1.0, "tm_fe": -1.0, "lex_ef": -1.0, "lex_fe": -1.0, "phr_topic": float(good)}
    table = spark.createDataFrame([("p|s", "x", "a", feats(1)), ("p|s", "x", "z", feats(0)), ("p|s", "y", "b", feats(1)), ("p|s", "y", "z", feats(0))], "pair_id string, f string, e string, feats map<string,double>")
    lm = {"p": {"z": 5, "a": 1, "b": 1, "z z": 4, "<s>": 5, "<s> z": 5}}
    weights = mt.tune(dev, table, lm, ["p|s"], iters=4, kbest=4, step=1.0)
    best = mt.decode(dev, table, lm, weights).where("rank = 0").select("hyp").distinct().collect()
    assert weights["p|s"]["phr_topic"] > mt.START["phr_topic"] and [r["hyp"] for r in best] == ["a b"]
