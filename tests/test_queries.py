"""Spark against SQL on the smallest tables, plan shapes, and the split of words."""

import os

import duckdb
import pytest

from lexbridge.plans import registry

SF = "/root/testdata/sf0.001"
SOME = ["c_source_words", "s_topic", "s_ctx_ency", "o_topn_edit", "b_fusion_subset", "l_negatives", "m_em_round", "m_union", "m_bleu", "p_lexical", "w_phrase_filters", "w_oov_stats", "t_char_lm", "w_vector_knn", "op_asof_join", "op_range_join", "op_window_frames", "r_daily", "r_sessions", "r_upsert", "r_late"]
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return con


@pytest.mark.parametrize("name", SOME)
def test_spark_equals_sql(spark, duck, name):
    ours = registry.QUERIES[name](spark, SF)
    cols = sorted(ours.columns)
    theirs = duck.sql(registry.ORACLES[name])
    assert sorted(theirs.columns) == cols
    want = duck.sql(f"SELECT {', '.join(cols)} FROM ({registry.ORACLES[name]})").fetchall()
    key = lambda r: tuple(map(str, r))
    assert sorted(map(tuple, ours.select(*cols).collect()), key=key) == sorted(want, key=key)


def test_every_oracle_has_its_query():
    assert set(registry.ORACLES) <= set(registry.QUERIES)


def test_thirds_are_disjoint_and_even(spark):
    from lexbridge.operators import lexicon as L

    words = L.world(spark, SF, ("px_far",)).words.collect()
    assert len({w["f"] for w in words}) == len(words)
    sizes = [sum(w["part"] == p for w in words) for p in ("train", "dev", "test")]
    assert max(sizes) - min(sizes) <= 1


def test_plans_stay_in_the_jvm_and_prune(spark):
    plan = registry.QUERIES["o_topn_ency_topic"](spark, SF)._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan
    assert "Python" not in plan and "NestedLoop" not in plan


def test_supervised_ranking_beats_fusion_on_average(spark):
    found = {r["pair_id"]: r for r in registry.QUERIES["w_lexicon_top10"](spark, SF).collect()}
    assert found["mean"]["supervised"] > found["mean"]["fusion"]
