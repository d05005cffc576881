"""Word and phrase vectors: one space for two languages, composition, and nearest neighbours."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexbridge.storage import Scratch


def ppmi(counts: DataFrame) -> DataFrame:
    """(word, key, v): positive pointwise mutual information of (word, key, c)."""
    total = F.broadcast(counts.agg(F.sum("c").alias("_t")))
    row, col = F.sum("c").over(Window.partitionBy("word")), F.sum("c").over(Window.partitionBy("key"))
    value = F.ln(F.col("c") * F.col("_t") / (F.col("_r") * F.col("_k")))
    return counts.withColumn("_r", row).withColumn("_k", col).crossJoin(total).select("word", "key", value.alias("v")).where("v > 0")


def _unit_start(words: DataFrame, dim: int) -> DataFrame:
    """A fixed pseudo-random vector for each word, from hashes."""
    parts = [(F.pmod(F.xxhash64(F.col("key"), F.lit(i)), F.lit(2001)) - 1000) / 1000.0 for i in range(dim)]
    return words.select("key", F.array(*parts).alias("q"))


def _add(dim: int):
    return F.array(*[F.sum(F.col("v") * F.col("q")[i]) for i in range(dim)])


def factorize(cells: DataFrame, dim: int = 16, iters: int = 4) -> DataFrame:
    """(word, vec): leading directions of the sparse matrix (word, key, v) by block power iteration.

    A round multiplies by the matrix and back: two joins on a key and two grouped sums.  Between rounds the block is
    made orthogonal with its dim x dim Gram matrix, the only thing that reaches the driver.
    """
    scratch = Scratch(cells.sparkSession, "factors")
    cells = scratch.table(cells, "cells")
    q = scratch.table(_unit_start(cells.select("key").distinct(), dim), "q0")
    for turn in range(iters):
        left = cells.join(q, "key").groupBy("word").agg(_add(dim).alias("q"))
        back = scratch.table(cells.join(left, "word").groupBy("key").agg(_add(dim).alias("q")), f"b{turn}")
        q = scratch.table(_orthogonal(back, dim), f"q{turn + 1}")
    out = cells.join(q, "key").groupBy("word").agg(_add(dim).alias("vec"))
    return out


def _orthogonal(block: DataFrame, dim: int) -> DataFrame:
    sums = [F.sum(F.col("q")[i] * F.col("q")[j]) for i in range(dim) for j in range(dim)]
    gram = np.array(block.agg(*sums).first(), float).reshape(dim, dim)
    values, vectors = np.linalg.eigh(gram)
    turn = vectors / np.sqrt(np.maximum(values, 1e-12))
    cols = [sum((F.col("q")[i] * F.lit(float(turn[i, j])) for i in range(1, dim)), F.col("q")[0] * F.lit(float(turn[0, j]))) for j in range(dim)]
    return block.select("key", F.array(*cols).alias("q"))


def alternate(cells: DataFrame, partners: DataFrame, dim: int = 16, rounds: int = 5, share: float = 0.5) -> DataFrame:
    """(word, vec): each word's vector is the mean of its neighbours' vectors and of its dictionary partners'."""
    scratch = Scratch(cells.sparkSession, "alternate")
    cells = scratch.table(cells, "cells")
    words = cells.select(F.col("word").alias("key")).union(cells.select("key")).union(partners.select(F.col("a").alias("key"))).distinct()
    q = scratch.table(_unit_start(words, dim), "q0")
    unit = lambda a: F.transform(a, lambda x: x / F.sqrt(F.greatest(F.aggregate(a, F.lit(0.0), lambda s, y: s + y * y), F.lit(1e-12))))
    for turn in range(rounds):
        near = cells.join(q, "key").groupBy("word").agg(_add(dim).alias("s"))
        bound = partners.select(F.col("a").alias("word"), F.col("b").alias("key"), F.lit(1.0).alias("v")).join(q, "key").groupBy("word").agg(_add(dim).alias("t"))
        both = near.join(bound, "word", "full").select(F.col("word").alias("key"), unit(F.col("s")).alias("s"), unit(F.col("t")).alias("t"))
        zero = F.array_repeat(F.lit(0.0), dim)
        mixed = F.zip_with(F.coalesce("s", zero), F.coalesce("t", zero), lambda x, y: (1 - share) * x + share * y)
        q = scratch.table(both.select("key", unit(mixed).alias("q")), f"q{turn + 1}")
    return q.select(F.col("key").alias("word"), F.col("q").alias("vec"))


def orthogonal_map(pairs: DataFrame, dim: int) -> np.ndarray:
    """The rotation that takes vectors x nearest to y over (x, y): from one dim x dim aggregate."""
    cross = np.array(pairs.agg(*[F.sum(F.col("x")[i] * F.col("y")[j]) for i in range(dim) for j in range(dim)]).first(), float).reshape(dim, dim)
    u, _, v = np.linalg.svd(cross)
    return u @ v


def compose(phrases: DataFrame, vectors: DataFrame, how: str = "mean", rel: DataFrame | None = None, a: float = 1e-3) -> DataFrame:
    """(phrase, vec) of (phrase) from (word, vec): sum, mean, or a mean weighted by a / (a + relative frequency)."""
    words = phrases.select("phrase", F.posexplode(F.split("phrase", " ")).alias("pos", "word")).join(vectors, "word")
    weight = F.lit(1.0)
    if how == "sif":
        words, weight = words.join(rel, "word"), F.lit(a) / (F.lit(a) + F.col("rel"))
    spread = words.select("phrase", weight.alias("w"), F.posexplode("vec").alias("k", "x"))
    summed = spread.groupBy("phrase", "k").agg((F.sum(F.col("w") * F.col("x")) / (F.lit(1.0) if how == "sum" else F.sum("w"))).alias("x"))
    return summed.groupBy("phrase").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "x"))), lambda s: s["x"]).alias("vec"))


def nearest(queries: DataFrame, base: DataFrame, k: int = 10) -> DataFrame:
    """(q, id, score, rank): exact cosine neighbours of a stated, bounded set of queries (q, vec) among (id, vec).

    The queries are broadcast as one matrix; every block of the base is one matrix product and keeps its own best.
    """
    rows = queries.select("q", "vec").collect()  # a stated query set
    if not rows:
        return base.sparkSession.createDataFrame([], "q long, id long, score double, rank int")
    matrix = np.array([r["vec"] for r in rows], float)
    shared = base.sparkSession.sparkContext.broadcast(([r["q"] for r in rows], matrix / np.linalg.norm(matrix, axis=1, keepdims=True)))

    def run(frames):
        names, m = shared.value
        for pdf in frames:
            x = np.array(pdf["vec"].tolist(), float)
            if not len(x):
                continue
            score = m @ (x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)).T
            top = np.argsort(-np.round(score, 6), axis=1, kind="stable")[:, : k + 1]
            ids = pdf["id"].to_numpy()
            yield pd.DataFrame({"q": np.repeat(np.array(names, np.int64), top.shape[1]), "id": ids[top.ravel()], "score": np.take_along_axis(score, top, 1).ravel()})

    found = base.select("id", "vec").mapInPandas(run, "q long, id long, score double").where("q <> id")
    order = Window.partitionBy("q").orderBy(F.round("score", 6).desc(), "id")
    return found.select("q", "id", F.round("score", 6).alias("score"), F.row_number().over(order).alias("rank")).where(F.col("rank") <= k)


def search(queries: DataFrame, base: DataFrame, dim: int, k: int = 10, tables: int = 8, seed: int = 7) -> DataFrame:
    """(q, id, score, rank): cosine neighbours of (q, vec) among (id, vec), of as many queries as there are phrases.

    Nothing is gathered: both sides get a code a table, the signs of random projections, and meet in equal codes; met
    pairs are scored exactly.  Codes have a bit for each doubling of the base beyond 64 rows, so that buckets keep their
    size as data grow.  Neighbours that share no code are missed; ``tables`` buys recall.  Null, zero and wrong-sized
    vectors find nothing; repeated rows are one; an empty side gives an empty result.
    """
    n = base.count()
    bits = int(np.clip(np.ceil(np.log2(max(n, 1) / 64)), 1, 20))
    planes = np.random.default_rng(seed).standard_normal((tables * bits, dim))
    weight = (1 << np.arange(bits)).astype(np.int64)

    def run(frames):
        for pdf in frames:
            x = np.array([v for v in pdf["vec"]], float).reshape(-1, dim)
            code = ((x @ planes.T > 0).reshape(len(x), tables, bits) * weight).sum(2)
            yield pdf.assign(codes=list(code))

    def coded(side: DataFrame, key: str) -> DataFrame:
        length = F.aggregate("vec", F.lit(0.0), lambda s, y: s + y * y)
        sound = side.select(F.col(key).cast("long").alias(key), F.col("vec").cast("array<double>").alias("vec")).where((F.size("vec") == dim) & (length > 0)).dropDuplicates([key])
        unit = sound.select(key, F.transform("vec", lambda y: y / F.sqrt(length)).alias("vec"))
        return unit.mapInPandas(run, f"{key} long, vec array<double>, codes array<long>")

    a, b = coded(queries, "q"), coded(base, "id")
    spread = lambda x, key: x.select(key, F.posexplode("codes").alias("t", "code"))
    met = spread(a, "q").join(spread(b, "id"), ["t", "code"]).where("q <> id").select("q", "id").distinct()
    both = met.join(a.select("q", F.col("vec").alias("x")), "q").join(b.select("id", F.col("vec").alias("y")), "id")
    cosine = F.round(F.aggregate(F.zip_with("x", "y", lambda x, y: x * y), F.lit(0.0), lambda s, y: s + y), 6)
    order = Window.partitionBy("q").orderBy(F.col("score").desc(), "id")
    return both.select("q", "id", cosine.alias("score")).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


RIDGES = (1e-6, 1e-3, 1e-2, 0.1, 1.0, 10.0, 100.0)


def learn_composition(rows: DataFrame, dim: int, ridges: tuple[float, ...] = RIDGES, folds: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """The matrices A and B of least squared error |v - (x A + y B)| over rows (x, y, v) of a phrase's two words and the phrase.

    Both are pulled towards half the identity, the mean of the words, by the one of ``ridges`` that has the least error on
    folds of these rows that were left out.  All sums come from one aggregate, a row a fold, of a size that the dimension
    fixes; only they reach the driver.  Rows with a null vector are left out; without rows both matrices are half the identity.
    """
    size = 2 * dim
    both = rows.select(F.concat("x", "y").alias("z"), "v").where("z is not null and v is not null").withColumn("fold", F.pmod(F.xxhash64("z"), F.lit(folds)))
    terms = [F.sum(F.col("z")[i] * F.col("z")[j]) for i in range(size) for j in range(i, size)] + [F.sum(F.col("z")[i] * F.col("v")[j]) for i in range(size) for j in range(dim)]
    grams, crosses = [], []
    for found in both.groupBy("fold").agg(*terms).collect():
        sums, upper, gram = np.array(found[1:], float), np.triu_indices(size), np.zeros((size, size))
        gram[upper] = sums[: len(upper[0])]
        grams.append(gram + np.triu(gram, 1).T)
        crosses.append(sums[len(upper[0]) :].reshape(size, dim))
    half = np.eye(dim) / 2
    if not grams:
        return half, half
    start = np.concatenate([half, half])

    def solve(gram: np.ndarray, cross: np.ndarray, ridge: float) -> np.ndarray:
        pull = ridge * max(np.trace(gram) / size, 1e-12)
        return np.linalg.solve(gram + pull * np.eye(size), cross + pull * start)

    def left_out(ridge: float) -> float:
        error = 0.0
        for gram, cross in zip(grams, crosses, strict=True):
            m = solve(sum(grams) - gram, sum(crosses) - cross, ridge)
            error += np.trace(m.T @ gram @ m) - 2 * np.trace(m.T @ cross)
        return error

    best = solve(sum(grams), sum(crosses), min(ridges, key=left_out))
    return best[:dim], best[dim:]


def compose_learned(rows: DataFrame, a: np.ndarray, b: np.ndarray) -> DataFrame:
    """``rows`` with ``composed``, the vector x A + y B of their words' vectors x and y."""
    both = np.concatenate([a, b])
    value = [sum((F.col("_z")[i] * F.lit(float(both[i, j])) for i in range(1, len(both))), F.col("_z")[0] * F.lit(float(both[0, j]))) for j in range(both.shape[1])]
    return rows.withColumn("_z", F.concat("x", "y")).withColumn("composed", F.array(*value)).drop("_z")


def unit(x: str):
    """A vector column at length 1; zero stays zero."""
    length = F.sqrt(F.greatest(F.aggregate(x, F.lit(0.0), lambda s, y: s + y * y), F.lit(1e-24)))
    return F.transform(x, lambda y: y / length)


def cosine(x: str, y: str):
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda s, t: s * t), F.lit(0.0), lambda s, t: s + t)
    return dot(x, y) / F.sqrt(F.greatest(dot(x, x) * dot(y, y), F.lit(1e-24)))
