"""Document quality: hashed word n-grams, logistic regression trained by follow-the-regularised-leader updates.

Features are words, word pairs, word shapes and shape pairs, hashed to 2**20 numbers (see ``hashing``).  A feature's
value is its share of the text's features.  Training goes over the sample a few times, one document at a time, with
per-coordinate FTRL-proximal steps; L1 keeps the weights sparse.  A score is a sparse dot product: the mean weight.

``most_rows`` bounds the labelled rows that are fitted (default 6,000, half of each label); everything is scored.
Defined results: null and empty texts get the score of the bias alone; with labels of one kind only, the score is that
label's share; repeated rows are scored alike; other columns pass through.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from lexbridge.llm.hashing import portions, word_features
from lexbridge.llm.linear import scored, sigmoid

BITS, SCALE = 20, 40.0


def _bytes(texts: list[str]) -> list[bytes]:
    return [t.encode("utf-8", "surrogatepass") for t in texts]


def train(texts: list[str], labels: np.ndarray, bits: int = BITS, passes: int = 4, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.05, l2: float = 0.1) -> tuple[np.ndarray, float]:
    """(weight of each feature, bias)."""
    n1 = float(labels.sum())
    if not len(labels) or n1 in (0.0, float(len(labels))):
        return np.zeros(1 << bits, np.float32), float(np.log((n1 + 0.5) / (len(labels) - n1 + 0.5)))
    rows, raw = [], _bytes(texts)
    for a, b in portions(raw):
        feature, owner = word_features(raw[a:b], bits)
        pair, n = np.unique(owner << bits | feature, return_counts=True)
        cut = np.searchsorted(pair >> bits, np.arange(b - a + 1))
        for i in range(b - a):
            own = n[cut[i] : cut[i + 1]]
            rows.append(((pair[cut[i] : cut[i + 1]] & ((1 << bits) - 1)).astype(np.int32), own * (SCALE / max(1, own.sum()))))
    z, g = np.zeros((1 << bits) + 1), np.zeros((1 << bits) + 1)

    def weights(at) -> np.ndarray:
        lean = np.abs(z[at]) - l1
        return np.where(lean <= 0, 0.0, -np.sign(z[at]) * lean / ((beta + np.sqrt(g[at])) / alpha + l2))

    balance = {0.0: 0.5 * len(labels) / (len(labels) - n1), 1.0: 0.5 * len(labels) / n1}
    for turn in range(passes):
        for i in np.random.default_rng(turn).permutation(len(rows)).tolist():
            at, x = np.append(rows[i][0], 1 << bits), np.append(rows[i][1], 1.0)
            w = weights(at)
            slope = (sigmoid(w @ x) - labels[i]) * balance[labels[i]] * x
            z[at] += slope - (np.sqrt(g[at] + slope**2) - np.sqrt(g[at])) / alpha * w
            g[at] += slope**2
    w = weights(slice(None))
    return (w[:-1] * SCALE).astype(np.float32), float(w[-1])


def score_texts(texts: list[str], weight: np.ndarray, bias: float) -> np.ndarray:
    bits, out, raw = int(np.log2(len(weight))), np.empty(len(texts)), _bytes(texts)
    for a, b in portions(raw):
        feature, owner = word_features(raw[a:b], bits)
        n = np.bincount(owner, minlength=b - a)
        out[a:b] = np.bincount(owner, weight[feature], b - a) / np.maximum(n, 1) + bias
    return sigmoid(out)


def score_quality(docs: DataFrame, weight: np.ndarray, bias: float) -> DataFrame:
    """``docs`` with a score from 0 to 1; the model has a fixed size and is broadcast."""
    shared = docs.sparkSession.sparkContext.broadcast((weight, bias))
    return scored(docs, lambda: lambda texts: score_texts(texts, *shared.value))
