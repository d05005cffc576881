"""The supervised ranker: negatives, linear learners, greedy feature choice, scoring.

Training rows of a pair are bounded by its dictionary, not by the corpus, so one task a pair holds them and makes all
passes; scoring is a projection with literal weights and stays in generated code.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexbridge.functions.text import hash_number
from lexbridge.operators.lexicon import FEATURES, World, positions, with_spelling
from lexbridge.operators.signals import SIGNALS

TRIES = 10


def negatives(positive: DataFrame, w: World, ratio: int = 3) -> DataFrame:
    """(pair_id, f, e, r): ``ratio`` random candidates for each positive (pair_id, f, e), never a true translation.

    The r-th draw for a word is the candidate whose number is the hash of word and r; true translations are passed over.
    """
    numbered = w.targets.select("pair_id", "e", (F.row_number().over(Window.partitionBy("pair_id").orderBy("e")) - 1).alias("no"))  # candidates of a pair are a vocabulary: bounded by the language
    sizes = F.broadcast(numbered.groupBy("pair_id").agg(F.count("*").alias("size")))
    wanted = positive.groupBy("pair_id", "f").agg((F.count("*") * ratio).alias("wanted"))
    draws = wanted.join(sizes, "pair_id").select("pair_id", "f", "wanted", F.explode(F.sequence(F.lit(1).cast("long"), F.col("wanted") + TRIES)).alias("r"), "size")
    draws = draws.withColumn("no", hash_number(F.concat("f", F.col("r").cast("string"))) % F.col("size"))
    drawn = draws.join(numbered, ["pair_id", "no"]).join(w.dictionary, ["pair_id", "f", "e"], "left_anti")
    drawn = drawn.groupBy("pair_id", "f", "e", "wanted").agg(F.min("r").alias("r"))
    turn = F.row_number().over(Window.partitionBy("pair_id", "f").orderBy("r"))
    return drawn.withColumn("k", turn).where("k <= wanted").select("pair_id", "f", "e", "r")


def training_rows(listed: DataFrame, w: World, words: DataFrame, ratio: int = 3) -> DataFrame:
    """Features of the true translations of ``words`` and of their negatives; pairs in no list have zero similarities."""
    positive = w.dictionary.join(words.select("pair_id", "f"), ["pair_id", "f"]).join(w.targets.select("pair_id", "e"), ["pair_id", "e"])
    chosen = positive.select("pair_id", "f", "e").unionByName(negatives(positive, w, ratio).select("pair_id", "f", "e"))
    bare = listed.drop("edit", "freq", "same_string", "label")
    found = bare.join(F.broadcast(chosen), ["pair_id", "f", "e"], "left_semi")  # a few rows a source word
    wide = chosen.join(found, ["pair_id", "f", "e"], "left").fillna(0.0)
    return with_spelling(wide, w, words)


def sgd_many(x: np.ndarray, y: np.ndarray, masks: np.ndarray, logistic: np.ndarray | bool = False, update: str = "exact", passes: int = 100, rate: float = 0.5, decay: float = 0.5) -> np.ndarray:
    """Weights (models, features + 1) after ``passes`` over the rows in their order; the last one is the constant.

    All models see the same rows and go through them together: ``masks`` (models, features) says which features a model
    has, ``logistic`` which of them minimise logistic instead of squared loss.

    plain: one decaying step size.  adaptive: per-coordinate steps by the root of summed squared slopes.  scaled: also
    divided by the largest magnitude seen of the coordinate.  exact: scaled, and a row's step follows the loss curve to
    its end, so that with squared loss a prediction never passes its label.
    """
    masks = np.concatenate([masks, np.ones((len(masks), 1))], axis=1)
    rows = np.concatenate([x, np.ones((len(x), 1))], axis=1)
    logistic = np.broadcast_to(np.asarray(logistic, bool), (len(masks),))
    some, every = bool(logistic.any()), bool(logistic.all())
    weight, squares, largest, t = np.zeros(masks.shape), np.zeros(masks.shape), np.full(masks.shape, 1e-12), 0
    for _ in range(passes):
        for row, label in zip(rows, y.tolist(), strict=True):
            t += 1
            row = masks * row
            guess = (row * weight).sum(axis=1)
            slope = guess - label
            if some:
                sign = 1.0 if label > 0 else -1.0
                curved = -sign / (1.0 + np.exp(np.minimum(35.0, sign * guess)))
                slope = curved if every else np.where(logistic, curved, slope)
            gradient = slope[:, None] * row
            if update == "plain":
                weight -= rate / (1 + t) ** decay * gradient
                continue
            squares += gradient * gradient
            direction = row / np.maximum(squares, 1e-12) ** decay
            if update != "adaptive":
                np.maximum(largest, np.abs(row), out=largest)
                direction /= largest
            step = rate * slope
            if update == "exact":
                reach = np.maximum(rate * (direction * row).sum(axis=1), 1e-12)
                whole = step * -np.expm1(-reach) / reach
                if some:
                    margin = sign * guess
                    whole = np.where(logistic, -sign * rate * (_far_along(margin, reach) - margin) / reach, whole)
                step = whole
            weight -= step[:, None] * direction
    return weight


def _far_along(margin: np.ndarray, reach: np.ndarray) -> np.ndarray:
    """Where a margin that moves by 1 / (1 + e^margin) a unit of ``reach`` arrives: the z with z + e^z = margin + e^margin + reach."""
    margin = np.clip(margin, -30.0, 30.0)
    goal = margin + np.exp(margin) + reach
    z = np.where(goal > 1, np.log(np.maximum(goal, 1.0)), goal)  # never below the solution by more than a Newton step mends
    for _ in range(6):
        grown = np.exp(np.minimum(z, 40.0))
        z = z - (z + grown - goal) / (1 + grown)
    return np.maximum(z, margin)


def sgd(x: np.ndarray, y: np.ndarray, order: np.ndarray, loss: str = "squared", update: str = "exact", passes: int = 100, rate: float = 0.5, decay: float = 0.5) -> np.ndarray:
    """One model of ``sgd_many`` over the rows in ``order``."""
    return sgd_many(x[order], y[order], np.ones((1, x.shape[1])), loss == "logistic", update, passes, rate, decay)[0]


def normal_equations(x: np.ndarray, y: np.ndarray, ridge: float = 1e-6) -> np.ndarray:
    x = np.concatenate([x, np.ones((len(x), 1))], axis=1)
    return np.linalg.solve(x.T @ x + ridge * np.eye(x.shape[1]), x.T @ y)


def gram(rows: DataFrame, features: list[str] = FEATURES) -> DataFrame:
    """One aggregate with all sums that closed-form least squares needs: (pair_id, n, a, b, value)."""
    cols = [*features, "label"]
    sums = [F.sum(F.col(a) * F.col(b)).alias(f"{a}*{b}") for i, a in enumerate(cols) for b in cols[i:]]
    wide = rows.select("pair_id", *[F.col(c).cast("double").alias(c) for c in cols]).groupBy("pair_id").agg(*sums)
    return wide.unpivot("pair_id", [c for c in wide.columns if c != "pair_id"], "term", "value").select("pair_id", "term", F.round("value", 4).alias("value"))


WEIGHTS = "pair_id string, loss string, update string, train_rows long, features array<string>, w array<double>, final_loss double"


def fit(rows: DataFrame, features: list[str] = FEATURES, loss: str = "squared", update: str = "exact", passes: int = 100, per: str = "pair") -> DataFrame:
    """One model a pair, or one pooled model for all (``per='pooled'``)."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("_order", kind="stable")
        x, y = pdf[features].to_numpy(float), pdf["label"].to_numpy(float)
        w = normal_equations(x, y) if update == "closed" else sgd(x, y, np.arange(len(y)), loss, update, passes)
        guess = x @ w[:-1] + w[-1]
        lost = np.mean((guess - y) ** 2) if loss == "squared" else np.mean(np.log1p(np.exp(-np.where(y > 0, guess, -guess))))
        name = pdf["pair_id"].iloc[0] if per == "pair" else "pooled"
        return pd.DataFrame([(name, loss, update, len(y), features, w.tolist(), float(lost))], columns=["pair_id", "loss", "update", "train_rows", "features", "w", "final_loss"])

    ordered = rows.withColumn("_order", F.md5(F.concat("f", F.lit("|"), "e")))
    return (ordered.groupBy("pair_id") if per == "pair" else ordered.withColumn("_all", F.lit(1)).groupBy("_all")).applyInPandas(run, WEIGHTS)


def weights_of(models: DataFrame) -> dict[str, dict[str, float]]:
    """Small: one row a pair."""
    return {r["pair_id"]: dict(zip([*r["features"], "_constant"], r["w"], strict=True)) for r in models.collect()}


def linear(weights: dict[str, dict[str, float]]) -> Column:
    """A model's value as an expression: literal weights, chosen by pair."""
    out = None
    for pair, w in sorted(weights.items()):
        value = F.lit(w["_constant"])
        for name in sorted(k for k in w if k != "_constant"):
            value = value + F.col(name) * F.lit(w[name])
        out = F.when(F.col("pair_id") == pair, value) if out is None else out.when(F.col("pair_id") == pair, value)
    return out


def score(feats: DataFrame, weights: dict[str, dict[str, float]], places: int = 6) -> DataFrame:
    """Candidates reranked by their models: (pair_id, f, e, score, position)."""
    return positions(feats.select("pair_id", "f", "e", F.round(linear(weights), places).alias("score")))


def columns_of(feature: str, group: str) -> list[str]:
    return [feature] if group == "column" or feature == "same_string" else [feature, f"rr_{feature}"]


TRIALS = "pair_id string, trial string, w array<double>"


def fit_trials(rows: DataFrame, trials: dict[str, tuple[list[str], str]], update: str = "exact", passes: int = 100) -> DataFrame:
    """(pair_id, trial, w) for trials of (features, loss): all models of a pair learn side by side in one task.

    ``w`` has a weight for each of FEATURES, 0 where a trial lacks it, and the constant.
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("_order", kind="stable")
        masks = np.array([[float(f in columns) for f in FEATURES] for columns, _ in trials.values()])
        w = sgd_many(pdf[FEATURES].to_numpy(float), pdf["label"].to_numpy(float), masks, np.array([loss == "logistic" for _, loss in trials.values()]), update, passes)
        return pd.DataFrame({"pair_id": pdf["pair_id"].iloc[0], "trial": list(trials), "w": w.tolist()})

    return rows.withColumn("_order", F.md5(F.concat("f", F.lit("|"), "e"))).groupBy("pair_id").applyInPandas(run, TRIALS)


def packed(listed: DataFrame) -> DataFrame:
    """(pair_id, f, cands): a row a source word with its listed candidates, which the lists bound; trials then need no shuffle."""
    one = F.struct("e", F.col("label").cast("int").alias("label"), F.array(*[F.col(c).cast("double") for c in FEATURES]).alias("x"))
    return listed.groupBy("pair_id", "f").agg(F.collect_list(one).alias("cands"))


def trial_hits(words: DataFrame, held: DataFrame, models: DataFrame, ks: tuple[int, ...] = (10,)) -> DataFrame:
    """(pair_id, f, trial, k, hit) of all ``words``: whether a right translation is among the first k by a trial's model."""
    import pyarrow as pa

    weights = {(r["pair_id"], r["trial"]): np.array(r["w"]) for r in models.collect()}  # a few numbers a pair and trial
    names = sorted({t for _, t in weights})
    shared = held.sparkSession.sparkContext.broadcast(weights)

    def run(batches):
        for batch in batches:
            out = []
            for pair, f, cands in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                rows = cands.values
                e, label = np.array(rows.field("e").to_pylist(), object), rows.field("label").to_numpy() > 0
                x = rows.field("x").flatten().to_numpy().reshape(len(e), -1)
                if not label.any():
                    continue
                first = np.argsort(np.argsort(e))  # ties go by word
                for t in names:
                    w = shared.value[pair, t]
                    value = np.round(x @ w[:-1] + w[-1], 6)
                    best = min(((-value[i], first[i]) for i in np.flatnonzero(label).tolist()))
                    place = 1 + int(((value > -best[0]) | ((value == -best[0]) & (first < best[1]))).sum())
                    out += [(pair, f, t, k) for k in ks if place <= k]
            cols = list(zip(*out, strict=True)) or [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.string(), pa.string(), pa.string(), pa.int32()), strict=True)], ["pair_id", "f", "trial", "k"])

    found = held.mapInArrow(run, "pair_id string, f string, trial string, k int").withColumn("hit", F.lit(1.0))
    asked = words.select("pair_id", "f", F.explode(F.array(*map(F.lit, names))).alias("trial"), F.lit(list(ks)).alias("_k")).select("pair_id", "f", "trial", F.explode("_k").alias("k"))
    return asked.join(found, ["pair_id", "f", "trial", "k"], "left").fillna(0.0, ["hit"])


def trial_accuracy(words: DataFrame, held: DataFrame, models: DataFrame, ks: tuple[int, ...] = (10,)) -> DataFrame:
    """(pair_id, trial, k, n, accuracy)."""
    hits = trial_hits(words, held, models, ks)
    return hits.groupBy("pair_id", "trial", "k").agg(F.count("*").alias("n"), F.round(F.avg("hit"), 6).alias("accuracy"))


def greedy(train: DataFrame, held: DataFrame, words: DataFrame, most: int = 6, group: str = "column", k: int = 10, passes: int = 100) -> list[tuple[int, str, str, float]]:
    """Forward selection on the dev third by the mean accuracy over pairs: rows (step, feature, pair_id, accuracy), with
    a last step ``all``.  ``train`` and ``held`` (from ``packed``) are stored tables.

    A trial is the stochastic learner on the chosen columns and one more; the trials of a step learn side by side.
    """
    pool = [*SIGNALS, "same_string"] if group == "signal" else list(FEATURES)
    columns = lambda names: [c for f in names for c in columns_of(f, group)]
    chosen, out = [], []

    def tried(trials: dict[str, list[str]]) -> dict[str, dict[str, float]]:
        models = fit_trials(train, {t: (columns(names), "squared") for t, names in trials.items()}, passes=passes)
        found: dict[str, dict[str, float]] = {t: {} for t in trials}
        for r in trial_accuracy(words, held, models, (k,)).collect():
            found[r["trial"]][r["pair_id"]] = r["accuracy"]
        return found

    for step in range(1, min(most, len(pool)) + 1):
        trials = {f: [*chosen, f] for f in pool if f not in chosen}
        found = tried(trials | ({"all": pool} if step == 1 else {}))
        if step == 1:
            everything = found.pop("all")
        best = min(trials, key=lambda f: (-np.mean(list(found[f].values()) or [0.0]), f))
        chosen.append(best)
        out += [(step, best, p, float(v)) for p, v in sorted(found[best].items())]
    return out + [(most + 1, "all", p, float(v)) for p, v in sorted(everything.items())]


def paired_bootstrap(a: DataFrame, b: DataFrame, n: int = 1000) -> DataFrame:
    """(pair_id, diff, p): mean difference b - a of 0/1 hits per word, and the share of resamples where it is not above 0.

    Resampling weighs each word by a Poisson draw taken from a hash, so it needs no random state and one aggregation.
    """
    both = a.select("pair_id", "f", F.col("hit").alias("x")).join(b.select("pair_id", "f", F.col("hit").alias("y")), ["pair_id", "f"])
    draws = both.select("pair_id", "f", (F.col("y") - F.col("x")).alias("d"), F.explode(F.sequence(F.lit(1), F.lit(n))).alias("s"))
    u = hash_number(F.concat(F.col("f"), F.lit("#"), F.col("s").cast("string"))) / F.lit(float(1 << 32))
    steps = np.cumsum([np.exp(-1.0) / np.prod(range(1, k + 1)) for k in range(8)])
    weight = sum((u > F.lit(float(c))).cast("int") for c in steps)
    resampled = draws.groupBy("pair_id", "s").agg((F.sum(F.col("d") * weight) / F.greatest(F.sum(weight), F.lit(1))).alias("m"))
    p = resampled.groupBy("pair_id").agg(F.avg((F.col("m") <= 0).cast("double")).alias("p"))
    return both.groupBy("pair_id").agg(F.avg(F.col("y") - F.col("x")).alias("diff")).join(p, "pair_id")
