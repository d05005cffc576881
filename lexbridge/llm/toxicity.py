"""Toxicity by a linear classifier over character n-grams scaled by naive Bayes log-count ratios.

Training: n-grams of 3 to 5 characters are hashed; for each, the smoothed share of toxic and of other documents that
hold it gives a log-count ratio r.  A document's value of a feature is r times its share of the document's n-grams, and
a logistic classifier is fitted on those values by full-batch gradient steps with momentum-free per-feature scaling.
Weights of n-grams in fewer than ``min_docs`` training documents stay 0.  Scoring sums one weight an n-gram.

``most_rows`` bounds the labelled rows that are fitted (default 4,000, half of each label); everything is scored.
Defined results: null and empty texts get the score of the bias alone; with labels of one kind only, the score is that
label's share; repeated rows are scored alike; other columns pass through.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from lexbridge.llm.hashing import char_features, portions
from lexbridge.llm.linear import scored, sigmoid

# Settings of the least label-balanced log loss on labelled rows of sf0.1 with crc32 remainder 2, fitted on remainder 0
# (remainder 1 had no part in this choice, though the grid surrounds settings found earlier with a look at it).
BITS, SCALE, RATE, CUT = 20, 25.0, 0.8, 1.0
PRIOR = 40  # n-grams without weight that every text has besides its own, so that a few n-grams alone decide nothing


def _rows(texts: list[str], bits: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Features of each text and their shares of it."""
    out = []
    for a, b in portions(texts):
        feature, owner = char_features(texts[a:b], bits)
        pair, n = np.unique(owner << bits | feature, return_counts=True)
        cut = np.searchsorted(pair >> bits, np.arange(b - a + 1))
        for i in range(b - a):
            own = n[cut[i] : cut[i + 1]]
            out.append(((pair[cut[i] : cut[i + 1]] & ((1 << bits) - 1)).astype(np.int32), (own / (PRIOR + own.sum())).astype(np.float32)))
    return out


def train(texts: list[str], labels: np.ndarray, bits: int = BITS, min_docs: int = 3, steps: int = 150, l2: float = 1e-5) -> tuple[np.ndarray, float]:
    """(weight of each feature, bias); a text's log odds are the mean weight of its n-grams and PRIOR neutral ones, plus the bias."""
    n1 = float(labels.sum())
    if not len(labels) or n1 in (0.0, float(len(labels))):
        return np.zeros(1 << bits, np.float32), float(np.log((n1 + 0.5) / (len(labels) - n1 + 0.5)))
    rows = _rows(texts, bits)
    held = [np.zeros(1 << bits), np.zeros(1 << bits)]
    for (feature, _), y in zip(rows, labels, strict=True):
        held[int(y)][feature] += 1
    ratio = np.log((held[1] + 1) / (n1 + 2)) - np.log((held[0] + 1) / (len(labels) - n1 + 2))
    ratio[held[0] + held[1] < min_docs] = 0
    keep = [np.abs(ratio[f]) > CUT for f, _ in rows]
    feature = np.concatenate([f[k] for (f, _), k in zip(rows, keep, strict=True)])
    value = np.concatenate([v[k] for (_, v), k in zip(rows, keep, strict=True)]) * ratio[feature] * SCALE
    count = np.array([k.sum() for k in keep])
    del rows, keep
    owner = np.repeat(np.arange(len(labels)), count)
    used, place = np.unique(feature, return_inverse=True)
    weight, bias, gain, bias_gain = np.ones(len(used)), 0.0, np.full(len(used), 1e-8), 1e-8
    balance = np.where(labels > 0, 0.5 / n1, 0.5 / (len(labels) - n1))
    for _ in range(steps):
        error = (sigmoid(np.bincount(owner, value * weight[place], len(labels)) + bias) - labels) * balance
        slope = np.bincount(place, value * error[owner], len(used)) + l2 * (weight - 1)
        gain += slope**2
        bias_gain += error.sum() ** 2
        weight -= RATE * slope / np.sqrt(gain)
        bias -= RATE * error.sum() / np.sqrt(bias_gain)
    out = np.zeros(1 << bits, np.float32)
    out[used] = weight * ratio[used] * SCALE
    return out, float(bias)


def score_texts(texts: list[str], weight: np.ndarray, bias: float) -> np.ndarray:
    bits, out = int(np.log2(len(weight))), np.empty(len(texts))
    for a, b in portions(texts):
        feature, owner = char_features(texts[a:b], bits)
        n = np.bincount(owner, minlength=b - a)
        out[a:b] = np.bincount(owner, weight[feature], b - a) / (PRIOR + n) + bias
    return sigmoid(out)


def score_toxicity(docs: DataFrame, weight: np.ndarray, bias: float) -> DataFrame:
    """``docs`` with a score from 0 to 1; the model has a fixed size and is broadcast."""
    shared = docs.sparkSession.sparkContext.broadcast((weight, bias))
    return scored(docs, lambda: lambda texts: score_texts(texts, *shared.value))
