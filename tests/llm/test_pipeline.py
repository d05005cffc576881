"""The pipeline's stages on planted rows."""

import random

import pytest


def text(rng, n=120):
    words = "the of and river stone garden quiet letter morning window paper green table under walk light".split()
    return " ".join(f"{rng.choice(words)}{rng.randint(0, 30)}" if rng.random() < 0.6 else rng.choice(words) for _ in range(n)) + "."


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    rng, path = random.Random(6), str(tmp_path_factory.mktemp("sf"))
    docs = [(i, text(rng)) for i in range(120)]
    junk = [(200 + i, " ".join(w + "***" for w in text(rng).split())) for i in range(60)]
    line = "Subscribe to our newsletter for the best stories of the whole week today"
    lined = [(300 + i, text(rng) + "\n" + line) for i in range(8)]
    copies = [(400, docs[3][1]), (401, docs[4][1].replace(docs[4][1].split()[60], "other", 1))]
    item = " ".join(f"benchword{i}" for i in range(14))
    leaked = [(500, text(rng) + " " + item)]
    rows = [(d, t, "en", "s", len(t)) for d, t in docs + junk + lined + copies + leaked]
    rows += [(600, None, None, None, None), (None, text(rng) + " " + item, "en", "s", 1), (500, text(rng), "en", "s", 1), (700, "", "en", "s", 0), (701, text(rng, 30000), "en", "s", 1)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(d, 1, 0) for d, _ in docs[:80]] + [(d, 0, 0) for d, _ in junk[:40]], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path


def test_each_decision_takes_effect(spark, folder):
    import corpus_pipeline as pipeline
    from lexbridge.storage import Scratch

    scratch, docs, kept = Scratch(spark, "test"), spark.read.parquet(f"{folder}/documents.parquet"), {}
    for name, stage in pipeline.STAGES:
        docs = scratch.table(stage(spark, docs, folder), name)
        kept[name] = docs
        if name != "pack":
            assert docs.columns == pipeline.COLUMNS
    ids = {n: {r["doc_id"] for r in d.select("doc_id").collect()} for n, d in kept.items()}
    assert not ids["quality"] & set(range(200, 260)) and ids["quality"] >= set(range(120)) | set(range(300, 308))
    texts = {r["doc_id"]: r["text"] for r in kept["line_dedup"].collect()}
    assert [d for d in range(300, 308) if "newsletter" in texts[d]] == [307]
    assert ids["line_dedup"] - ids["near_dedup"] == {400, 401, 700}
    assert [r["text"].count("benchword") for r in kept["near_dedup"].where("doc_id = 500").collect()].count(0) == 1
    assert ids["near_dedup"] - ids["decontaminate"] == {None}
    assert kept["decontaminate"].where("doc_id = 500").count() == 1 and kept["decontaminate"].where("text like '%benchword3%'").count() == 0
    assert ids["pack"] == ids["decontaminate"]


def test_run_returns_the_last_stage(spark, folder):
    import corpus_pipeline as pipeline

    assert {"doc_id", "piece", "sequence_id", "offset"} <= set(pipeline.run(spark, folder).columns)


def test_empty_tables_give_empty_stages(spark, folder, tmp_path):
    import corpus_pipeline as pipeline

    for name in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{folder}/{name}.parquet").limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    assert pipeline.run(spark, str(tmp_path)).count() == 0


def test_the_drivers_memory_is_settled_between_stages(spark, folder, monkeypatch):
    import corpus_pipeline as pipeline

    turns = []
    monkeypatch.setattr(pipeline, "STAGES", [(x, lambda spark, docs, sf_dir, x=x: (turns.append(x), docs)[1]) for x in "ab"])
    monkeypatch.setattr(pipeline, "settle", lambda spark: turns.append("settled"))
    assert pipeline.run(spark, folder).count() > 0
    assert turns == ["a", "settled", "b", "settled"]
