"""Search by vectors, learned composition, the transliteration switch, and the labels of compositional phrases."""

import numpy as np
from pyspark.sql import functions as F

from lexbridge.operators import learn
from lexbridge.operators import phrases as P
from lexbridge.operators import translit as T
from lexbridge.operators import vectors as V


def test_search_finds_near_vectors_and_scores_them_exactly(spark):
    rng = np.random.default_rng(5)
    base = rng.standard_normal((400, 12))
    queries = base[:40] + 0.05 * rng.standard_normal((40, 12))
    frame = lambda m, name, start: spark.createDataFrame([(start + i, [float(x) for x in v]) for i, v in enumerate(m)], f"{name} long, vec array<double>")
    found = V.search(frame(queries, "q", 10000), frame(base, "id", 0), 12, 1, 12).collect()
    assert sum(r["id"] == r["q"] - 10000 for r in found) >= 36  # 0.9 of brute force
    for r in found:
        x, y = queries[r["q"] - 10000], base[r["id"]]
        assert abs(r["score"] - x @ y / np.linalg.norm(x) / np.linalg.norm(y)) < 1e-5


def test_search_takes_odd_vectors_and_empty_sides(spark):
    rows = spark.createDataFrame([(1, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [0.0, 0.0]), (3, None), (4, [1.0])], "id long, vec array<double>")
    found = V.search(spark.createDataFrame([(9, [2.0, 0.0]), (8, None)], "q long, vec array<double>"), rows, 2).collect()
    assert [(r["q"], r["id"], r["score"], r["rank"]) for r in found] == [(9, 1, 1.0, 1)]
    assert V.search(rows.select(F.col("id").alias("q"), "vec"), rows.where("false"), 2).count() == 0


def test_learned_composition_recovers_the_matrices(spark):
    rng = np.random.default_rng(2)
    a, b = rng.standard_normal((3, 3)), rng.standard_normal((3, 3))
    x, y = rng.standard_normal((200, 3)), rng.standard_normal((200, 3))
    rows = spark.createDataFrame([(p.tolist(), q.tolist(), r.tolist()) for p, q, r in zip(x, y, x @ a + y @ b)], "x array<double>, y array<double>, v array<double>")
    left, right = V.learn_composition(rows, 3)
    assert np.allclose(left, a, atol=1e-4) and np.allclose(right, b, atol=1e-4)
    assert V.compose_learned(rows, left, right).where(V.cosine("v", "composed") < 0.9999).count() == 0
    left, _ = V.learn_composition(rows.where("false"), 3)
    assert np.allclose(left, np.eye(3) / 2)


def test_the_switch_learns_from_spelling_only(spark):
    english = spark.createDataFrame([("p", e) for e in ("marlon", "winter", "sandor", "kettle")], "pair_id string, e string")
    words = spark.createDataFrame([("p", f, 5) for f in ("marlon", "sandar", "qqxxzz", "zzyyxxq")], "pair_id string, f string, n long")
    rows = T.switch_rows(words, english)
    near = {r["f"]: (r["near"], r["nothing_near"]) for r in rows.collect()}
    assert near["marlon"] == (0.0, 0.0) and near["qqxxzz"] == (1.0, 1.0) and 0 < near["sandar"][0] < 0.5
    labelled = rows.withColumn("e", F.lit("")).withColumn("label", (F.col("nothing_near") == 0).cast("int"))
    models = learn.weights_of(learn.fit(labelled, T.SWITCH, loss="logistic"))
    assert {r["f"] for r in T.predict_switch(rows, models).where("transliterate").collect()} == {"marlon", "sandar"}


def test_labels_of_word_by_word_phrases(spark):
    table = spark.createDataFrame(
        [("p", "a", "x", {"tm_ef": -0.1}), ("p", "a", "z", {"tm_ef": -3.0}), ("p", "b", "y", {"tm_ef": -0.2}), ("p", "a b", "y x", {"tm_ef": -0.5}), ("p", "b a", "w", {"tm_ef": -0.5}), ("p", "a c", "x v", {"tm_ef": -0.5})],
        "pair_id string, f string, e string, feats map<string,double>",
    )
    assert {(r["phrase"], r["label"]) for r in P.word_by_word(table).collect()} == {("a b", 1), ("b a", 0)}
