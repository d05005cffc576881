"""Hashed n-gram features of many texts at once, in numpy.

Texts of a batch are laid end to end.  A word's hash is a difference of prefix sums of a polynomial modulo 2**64, a
character n-gram's hash grows by one character at a time, so no Python loop touches a word or a character.  Features of
a text come as (feature numbers, owners); n-grams never cross texts.
"""

from __future__ import annotations

import numpy as np

_P = 0x9E3779B97F4A7C15
_Q = pow(_P, -1, 1 << 64)


def _mix(h: np.ndarray, bits: int) -> np.ndarray:
    h = h ^ h >> np.uint64(31)
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return (h >> np.uint64(64 - bits)).astype(np.int64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


def word_features(texts: list[bytes], bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Words, pairs of words, word shapes and pairs of shapes.

    Words are runs without ASCII white space, A-Z lowered.  A shape is the class of the first character, the last two
    characters where they are punctuation (else their class), and whether the word repeats the one before it.
    """
    raw = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    begins = np.cumsum([0] + [len(t) + 1 for t in texts])[:-1]
    upper = (raw >= 65) & (raw <= 90)
    low = raw + upper.astype(np.uint8) * 32
    space = (raw == 32) | ((raw >= 9) & (raw <= 13))
    edge = np.flatnonzero(np.diff(space, prepend=True))
    start, end = edge[::2], edge[1::2]
    if not len(start):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum((low.astype(np.uint64) + np.uint64(1)) * _powers(_P, len(low)))])
    word = (total[end] - total[start]) * _powers(_Q, len(low))[start]
    owner = np.searchsorted(begins, start, "right") - 1
    kind = np.full(256, 1, np.uint64)  # classes: letters and non-ASCII, digits, each punctuation mark by itself
    kind[48:58] = 2
    for x in [*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]:
        kind[x] = x
    again = np.concatenate([[False], (word[1:] == word[:-1]) & (owner[1:] == owner[:-1])])
    first = kind[raw[start]] + np.uint64(200) * (upper[start].astype(np.uint64) + (upper[start] & upper[np.minimum(start + 1, end - 1)]))
    shape = first + np.uint64(1000) * kind[raw[end - 1]] + np.uint64(1 << 20) * kind[raw[np.maximum(end - 2, start)]] + np.uint64(1 << 30) * again.astype(np.uint64)
    pair = owner[1:] == owner[:-1]
    k = [np.uint64(x) for x in (0x1B873593, 0xCC9E2D51, 0x85EBCA6B, 0xC2B2AE35)]
    features = [word * k[0], (word[:-1] * k[1] + word[1:] * k[3])[pair], shape * k[2] + np.uint64(7), (shape[:-1] * k[0] + shape[1:] * k[2] + np.uint64(13))[pair]]
    return np.concatenate([_mix(f, bits) for f in features]), np.concatenate([owner, owner[1:][pair], owner, owner[1:][pair]])


def char_features(texts: list[str], bits: int, orders: tuple[int, ...] = (3, 4, 5)) -> tuple[np.ndarray, np.ndarray]:
    """Character n-grams of lower-cased texts, each with a space before and after it."""
    padded = [f" {t.lower()} " for t in texts]
    code = np.frombuffer("".join(padded).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    lens = np.array([len(p) for p in padded], np.int64)
    owner = np.repeat(np.arange(len(texts)), lens)
    left = np.repeat(np.cumsum(lens), lens) - np.arange(len(code))  # characters to the end of the text
    out, of = [], []
    h = code.copy()
    for n in range(2, max(orders) + 1):
        if len(code) < n:
            break
        h = h[: len(code) - n + 1] * np.uint64(_P) + code[n - 1 :]
        if n in orders:
            inside = left[: len(h)] >= n
            out.append(_mix(h[inside] + np.uint64(n), bits))
            of.append(owner[: len(h)][inside])
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(out), np.concatenate(of)


def portions(texts: list, most: int = 1 << 20):
    """Ranges of texts of about ``most`` units in all; a longer text is a range of its own."""
    start, size = 0, 0
    for i, t in enumerate(texts):
        if i > start and size + len(t) > most:
            yield start, i
            start, size = i, 0
        size += len(t)
    if start < len(texts):
        yield start, len(texts)
