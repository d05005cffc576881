"""Findings of round 2: results that passed through the driver or filled the disk, and switches by size."""

import random
from collections import Counter

import duckdb
from pyspark.sql import functions as F

from lexbridge.llm import packing
from lexbridge.operators import mt
from lexbridge.plans import registry
from lexbridge.streaming import arrivals as A


def test_drained_streams_stay_off_the_driver(spark, tmp_path):
    path = str(tmp_path / "in")
    for day in ("2024-01-01", "2024-01-02"):
        spark.createDataFrame([(day, 1), (day, 2)], "day string, k long").coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema("day string, k long").option("maxFilesPerTrigger", 1).parquet(path)
    counts = A.run_once(stream.groupBy("k").agg(F.count("*").alias("n")))
    assert sorted(map(tuple, counts.collect())) == [(1, 2), (2, 2)]  # the last of two batches stands for all
    rows = A.run_once(stream, "append")
    assert rows.count() == 4
    assert all("FileScan parquet" in x._jdf.queryExecution().executedPlan().toString() for x in (counts, rows))
    none = spark.readStream.schema("day string, k long").parquet(str(tmp_path / "none*"))
    assert A.run_once(none, "append").count() == 0


def test_packing_follows_one_rule_for_any_number_of_items():
    def one_by_one(items, capacity):
        rooms = []
        for x in sorted(items, reverse=True):
            tight = min((i for i, room in enumerate(rooms) if room >= x), key=lambda i: rooms[i], default=None)
            if tight is None:
                rooms.append(capacity - x)
            else:
                rooms[tight] -= x
        return sorted(rooms)

    rng = random.Random(3)
    for _ in range(60):
        capacity = rng.choice([10, 37, 100])
        items = [rng.randint(1, capacity) for _ in range(rng.randint(0, 300))]
        made = packing.best_fit(Counter(items), capacity)
        assert Counter(x for b in made for x in b) == Counter(items)
        assert sorted(capacity - sum(b) for b in made) == one_by_one(items, capacity)
        assert packing.best_fit_bins(Counter(items), capacity) == len(made)
    many = Counter({x: 50 * x for x in range(30, 90)})  # beyond the old limit of 4,000 items
    made = packing.bin_completion(dict(many), 100)
    assert Counter({x: sum(k * t for f, t in made for y, k in f if y == x) for x in many}) == many
    assert sum(t for _, t in made) <= packing.best_fit_bins(many, 100)


def test_alignment_by_chunks_equals_rounds_over_all_cells(spark, monkeypatch):
    monkeypatch.setattr(mt, "CHUNK", 7)
    rng = random.Random(8)
    rows = [(p, str(i), [rng.choice("abcdef") for _ in range(rng.randint(0, 6))], [rng.choice("uvwxyz") for _ in range(rng.randint(0, 6))]) for p in "pq" for i in range(25)]
    bitext = spark.createDataFrame([*rows, ("p", "none", None, ["u"])], "pair_id string, sent_id string, f array<string>, e array<string>")
    pairs, table = mt.word_pairs(bitext).cache(), None
    for _ in range(3):
        table = mt.em_round(pairs, table).localCheckpoint()
    want = {(r["pair_id"], r["f"], r["e"]): r["p"] for r in table.collect()}
    best = {}
    for r in pairs.collect():
        at = (r["pair_id"], r["sent_id"], r["j"])
        best[at] = min(best.get(at, (0.0, 99)), (-round(want[r["pair_id"], r["f"], r["e"]], 9), r["i"]))
    found, links = mt.align_em(bitext, 3)
    got = {(r["pair_id"], r["f"], r["e"]): r["p"] for r in found.collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)
    assert sorted(map(tuple, links.collect())) == sorted((p, s, i, j) for (p, s, j), (_, i) in best.items() if i >= 0)
    plan = links._jdf.queryExecution().toString()
    assert "Window" not in plan and "posexplode" not in plan  # no cell is sorted or shuffled
    assert mt.align_em(bitext, 2, prior="diagonal")[1].count() > 0


def test_recursion_walks_over_a_given_table(spark):
    sf = "/root/testdata/sf0.001"
    con = duckdb.connect()
    con.sql(f"CREATE VIEW orders AS SELECT * FROM '{sf}/orders.parquet'")
    want = con.sql(registry.ORACLES["op_recursive_cte"]).fetchall()
    got = sorted(map(tuple, registry.QUERIES["op_recursive_cte"](spark, sf).collect()))
    assert got == sorted(want) and got[-1][1] == con.sql("SELECT count(*) FROM orders").fetchall()[0][0]
