"""A phrase-based translation pipeline over a small bitext: alignment, phrases, scores, language model, search, tuning.

The bitext is small by the problem's definition, and so are the language model and the tuning sets, which are broadcast
or come to the driver; everything drawn from monolingual corpora stays distributed.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexbridge.storage import Scratch

FLOOR = math.log(1e-4)
BASE = ["tm_ef", "tm_fe", "lex_ef", "lex_fe", "lm", "words", "phrases", "distortion", "is_induced"]


# --- word alignment -----------------------------------------------------------------------------------------------


def word_pairs(bitext: DataFrame) -> DataFrame:
    """(pair_id, sent_id, j, e, i, f): each English word with each source word of its sentence, and with none (i = -1)."""
    cols = ["pair_id", "sent_id"]
    rows = bitext.select(*cols, "f", F.posexplode("e").alias("j", "ew"))
    return rows.select(*cols, "j", F.col("ew").alias("e"), F.posexplode(F.concat(F.array(F.lit("")), "f")).alias("i", "f")).withColumn("i", F.col("i") - 1)


def em_round(pairs: DataFrame, table: DataFrame | None) -> DataFrame:
    """(pair_id, f, e, p): expected links under ``table`` (uniform if none), normalised per source word."""
    held = pairs.withColumn("p", F.lit(1.0)) if table is None else pairs.join(table, ["pair_id", "f", "e"])
    share = F.col("p") / F.sum("p").over(Window.partitionBy("pair_id", "sent_id", "j"))
    counts = held.withColumn("share", share).groupBy("pair_id", "f", "e").agg(F.sum("share").alias("c"))
    return counts.select("pair_id", "f", "e", (F.col("c") / F.sum("c").over(Window.partitionBy("pair_id", "f"))).alias("p"))


CHUNK = 16_000  # sentences that one task aligns at a time


class _Chunk:
    """Sentences of one pair as numbers.  A code names a (source word, English word) of the chunk; it follows from the
    sorted words alone, so that every pass over the chunk finds the same codes."""

    def __init__(self, pdf: pd.DataFrame):
        f, e = ([list(x) for x in pdf[c]] for c in ("f", "e"))
        self.sent_id = pdf["sent_id"].to_numpy()
        self.words_f, self.ids_f = np.unique(np.array([w for x in f for w in ("", *x)], object), return_inverse=True)
        self.words_e, self.ids_e = np.unique(np.array([w for x in e for w in x], object), return_inverse=True)
        self.nf, self.ne = (np.array([len(x) for x in side], np.int64) for side in (f, e))
        self.from_f, self.from_e = np.cumsum(self.nf + 1) - self.nf - 1, np.cumsum(self.ne) - self.ne

    def cells(self, step: int = 500):
        """Some sentences at a time: (sentence and j of each English word, its number of cells, their start, i and code of all cells)."""
        for low in range(0, len(self.ne), step):
            ne = self.ne[low : low + step]
            if not ne.sum():
                continue
            sent = np.repeat(np.arange(low, low + len(ne)), ne)
            j = np.arange(len(sent)) - np.repeat(np.cumsum(ne) - ne, ne)
            size = self.nf[sent] + 1
            start = np.cumsum(size) - size
            i = np.arange(int(size.sum())) - np.repeat(start, size)
            code = self.ids_f[np.repeat(self.from_f[sent], size) + i].astype(np.int64) * len(self.words_e) + np.repeat(self.ids_e[self.from_e[sent] + j], size)
            yield sent, j, size, start, i - 1, code

    def counts(self, held: np.ndarray | None = None, p: np.ndarray | None = None) -> pd.DataFrame:
        """(code, f, e, c): expected links under the probabilities ``p`` of the sorted codes ``held``, or uniform ones."""
        parts = [(np.zeros(0, np.int64), np.zeros(0))]
        for _, _, size, start, _, code in self.cells():
            if held is None:
                share = np.repeat(1.0 / size, size)
            else:
                share = p[np.searchsorted(held, code)]
                share = share / np.repeat(np.add.reduceat(share, start), size)
            kinds, at = np.unique(code, return_inverse=True)
            parts.append((kinds, np.bincount(at, share)))
        kinds, at = np.unique(np.concatenate([k for k, _ in parts]), return_inverse=True)
        c = np.bincount(at, np.concatenate([c for _, c in parts]), len(kinds))
        n = max(1, len(self.words_e))
        return pd.DataFrame({"code": kinds, "f": self.words_f[kinds // n], "e": self.words_e[kinds % n], "c": c})

    def links(self, held: np.ndarray, p: np.ndarray, prior: str) -> pd.DataFrame:
        """(sent_id, i, j): the best source word of each English word, the first of equal ones; none is no link."""
        rows = [(np.zeros(0, object), np.zeros(0, np.int64), np.zeros(0, np.int64))]
        for sent, j, size, start, i, code in self.cells():
            value = p[np.searchsorted(held, code)]
            if prior == "diagonal":
                gap = np.abs(i / np.maximum(np.repeat(self.nf[sent], size), 1) - np.repeat(j / self.ne[sent], size))
                value = np.floor(value * np.where(i < 0, 1.0, np.exp(-4 * gap)) * 1e9 + 0.5)
            top = np.flatnonzero(value == np.repeat(np.maximum.reduceat(value, start), size))
            best = i[top[np.searchsorted(top, start)]]
            rows.append((self.sent_id[sent[best >= 0]], best[best >= 0], j[best >= 0]))
        return pd.DataFrame({name: np.concatenate(x) for name, x in zip(("sent_id", "i", "j"), zip(*rows, strict=True), strict=True)})


def align_em(bitext: DataFrame, iters: int = 5, prior: str = "none") -> tuple[DataFrame, DataFrame]:
    """Lexical table (pair_id, f, e, p) and best links (pair_id, sent_id, i, j) after ``iters`` rounds of ``em_round``.

    ``prior='diagonal'`` weighs links by closeness to the sentence diagonal when the best ones are chosen.

    Cells of sentences are never written or shuffled.  Sentences lie in chunks, a chunk sends its sums of each word pair
    once a round and gets the new probabilities of these back.
    """
    scratch = Scratch(bitext.sparkSession, "align")
    plain = scratch.table(bitext.select("pair_id", "sent_id", "f", "e").where("f is not null and e is not null"), "plain")
    chunks = plain.withColumn("chunk", F.pmod(F.xxhash64("sent_id"), F.lit(max(1, -(-plain.count() // CHUNK)))).cast("int"))
    key, counted = ["pair_id", "chunk"], "pair_id string, chunk int, code long, f string, e string, c double"

    def named(out: pd.DataFrame, pdf: pd.DataFrame, *columns: str) -> pd.DataFrame:
        return out.assign(**{c: pdf[c].iloc[0] for c in columns})[[*columns, *out.columns]]

    def first(pdf: pd.DataFrame) -> pd.DataFrame:
        return named(_Chunk(pdf).counts(), pdf, *key)

    def again(pdf: pd.DataFrame, probs: pd.DataFrame) -> pd.DataFrame:
        probs = probs.sort_values("code")
        return named(_Chunk(pdf).counts(probs["code"].to_numpy(), probs["p"].to_numpy()), pdf, *key)

    def linked(pdf: pd.DataFrame, probs: pd.DataFrame) -> pd.DataFrame:
        probs = probs.sort_values("code")
        return named(_Chunk(pdf).links(probs["code"].to_numpy(), probs["p"].to_numpy(), prior), pdf, "pair_id")

    def back(p: Column) -> DataFrame:
        return table.select("pair_id", F.explode("held").alias("x"), p.alias("p")).select("pair_id", "x.chunk", "x.code", "p")

    table = None
    for k in range(iters):
        rows = chunks.groupBy(*key).applyInPandas(first, counted) if table is None else chunks.groupBy(*key).cogroup(back(F.col("p")).groupBy(*key)).applyInPandas(again, counted)
        # one shuffle by source word serves the sums and the shares; ``held`` says which chunks want a pair's probability
        sums = rows.repartition("pair_id", "f").groupBy("pair_id", "f", "e").agg(F.sum("c").alias("c"), F.collect_list(F.struct("chunk", "code")).alias("held"))
        table = scratch.table(sums.select("pair_id", "f", "e", (F.col("c") / F.sum("c").over(Window.partitionBy("pair_id", "f"))).alias("p"), "held"), f"round{k}")
        if k:
            scratch.drop(f"round{k - 1}")
    seen = F.round("p", 9) if prior == "none" else F.col("p")
    links = chunks.groupBy(*key).cogroup(back(seen).groupBy(*key)).applyInPandas(linked, "pair_id string, sent_id string, i int, j int")
    return table.drop("held"), links


def flipped(bitext: DataFrame) -> DataFrame:
    return bitext.select("pair_id", "sent_id", F.col("e").alias("f"), F.col("f").alias("e"))


def symmetrize(forward: DataFrame, backward: DataFrame, how: str = "grow") -> DataFrame:
    """Links (pair_id, sent_id, i, j) of two directions; ``backward`` has its i and j in the other order."""
    key = ["pair_id", "sent_id", "i", "j"]
    back = backward.select("pair_id", "sent_id", F.col("j").alias("i"), F.col("i").alias("j"))
    if how == "intersect":
        return forward.join(back, key)
    if how == "union":
        return forward.unionByName(back).distinct()
    marked = forward.withColumn("x", F.lit(1)).join(back.withColumn("y", F.lit(1)), key, "full")
    sents = marked.groupBy("pair_id", "sent_id").agg(F.collect_list(F.struct("i", "j", (F.col("x").isNotNull() & F.col("y").isNotNull()).alias("both"))).alias("links"))

    def run(frames):
        for pdf in frames:
            rows = [(p, s, i, j) for p, s, links in pdf.itertuples(index=False) for i, j in grow({(x["i"], x["j"]) for x in links if x["both"]}, {(x["i"], x["j"]) for x in links})]
            yield pd.DataFrame(rows, columns=key)

    return sents.mapInPandas(run, "pair_id string, sent_id string, i int, j int")


def grow(inner: set[tuple[int, int]], outer: set[tuple[int, int]]) -> list[tuple[int, int]]:
    """The intersection, grown by links of the union that touch it and cover a new word."""
    out = set(inner)
    changed = True
    while changed:
        changed = False
        for i, j in sorted(outer - out):
            near = any(abs(i - a) <= 1 and abs(j - b) <= 1 for a, b in out)
            if near and (all(a != i for a, _ in out) or all(b != j for _, b in out)):
                out.add((i, j))
                changed = True
    return sorted(out)


# --- phrases ------------------------------------------------------------------------------------------------------


def consistent(nf: int, ne: int, links: list[tuple[int, int]], most: int = 7) -> list[tuple[int, int, int, int]]:
    """Spans (f from, f to, e from, e to), ends included, with a link inside and none leaving, over unaligned borders."""
    out = []
    by_f = defaultdict(list)
    for i, j in links:
        by_f[i].append(j)
    used = {j for _, j in links}
    for a in range(nf):
        low, high = ne, -1
        for b in range(a, min(nf, a + most)):
            for j in by_f.get(b, ()):
                low, high = min(low, j), max(high, j)
            if high < 0 or high - low >= most or any(low <= j <= high and not a <= i <= b for i, j in links):
                continue
            left = low
            while left >= 0 and (left == low or left not in used):
                right = high
                while right < ne and (right == high or right not in used):
                    if right - left < most:
                        out.append((a, b, left, right))
                    right += 1
                left -= 1
    return out


def extract_phrases(bitext: DataFrame, links: DataFrame, most: int = 7) -> DataFrame:
    """(pair_id, f, e, links, n): phrase pairs as strings with inner links, counted."""
    held = links.groupBy("pair_id", "sent_id").agg(F.collect_list(F.struct("i", "j")).alias("l"))
    joined = bitext.select("pair_id", "sent_id", "f", "e").join(held, ["pair_id", "sent_id"]).drop("sent_id")

    def run(frames):
        for pdf in frames:
            rows = []
            for pair, f, e, held in pdf.itertuples(index=False):
                links = [(x["i"], x["j"]) for x in held]
                for a, b, c, d in consistent(len(f), len(e), links, most):
                    inner = " ".join(f"{i - a}-{j - c}" for i, j in sorted(links) if a <= i <= b and c <= j <= d)
                    rows.append((pair, " ".join(f[a : b + 1]), " ".join(e[c : d + 1]), inner))
            yield pd.DataFrame(rows, columns=["pair_id", "f", "e", "links"])

    found = joined.mapInPandas(run, "pair_id string, f string, e string, links string")
    return found.groupBy("pair_id", "f", "e", "links").agg(F.count("*").alias("n"))


def phrase_probs(extracted: DataFrame) -> DataFrame:
    """(pair_id, f, e, links, n, p_ef, p_fe): relative frequencies; the commonest links stand for a pair."""
    joint = extracted.groupBy("pair_id", "f", "e").agg(F.max_by("links", F.struct("n", "links")).alias("links"), F.sum("n").alias("n"))
    total = lambda c: F.sum("n").over(Window.partitionBy("pair_id", c))
    return joint.withColumn("p_ef", F.col("n") / total("f")).withColumn("p_fe", F.col("n") / total("e"))


def lexical_weights(phrases: DataFrame, table: DataFrame, name: str, out: str = "e", given: str = "f") -> DataFrame:
    """``phrases`` with ``name``: per output word the mean of p(word | linked words), multiplied over the phrase."""
    left, right = ("0", "1") if given == "f" else ("1", "0")
    link = F.transform(F.filter(F.split("links", " "), lambda x: x != ""), lambda x: F.named_struct(F.lit("g"), F.split(x, "-")[int(left)].cast("int"), F.lit("o"), F.split(x, "-")[int(right)].cast("int")))
    keys = ["pair_id", "f", "e"]
    words = phrases.select(*keys, link.alias("l"), F.split(F.col(given), " ").alias("_g"), F.posexplode(F.split(F.col(out), " ")).alias("o", "_w"))
    mine = F.filter("l", lambda x: x["o"] == F.col("o"))
    givens = F.when(F.size(mine) > 0, F.transform(mine, lambda x: F.get("_g", x["g"]))).otherwise(F.array(F.lit("")))
    spread = words.select(*keys, "o", F.col("_w").alias("tw"), F.explode(givens).alias("tg"))
    t = table.select("pair_id", F.col("f").alias("tg"), F.col("e").alias("tw"), "p")
    per_word = spread.join(t, ["pair_id", "tg", "tw"], "left").groupBy(*keys, "o").agg(F.avg(F.coalesce("p", F.lit(1e-7))).alias("m"))
    weights = per_word.groupBy(*keys).agg(F.exp(F.sum(F.ln("m"))).alias(name))
    return phrases.join(weights, keys, "left")


def phrase_table(bitext: DataFrame, most: int = 7, iters: int = 5, how: str = "grow") -> tuple[DataFrame, DataFrame]:
    """(pair_id, f, e, links, feats) with four log scores, and the lexical table p(e | f)."""
    scratch = Scratch(bitext.sparkSession, "phrases")
    t_ef, forward = align_em(bitext, iters)
    t_fe, backward = align_em(flipped(bitext), iters)
    probs = scratch.table(phrase_probs(extract_phrases(bitext, symmetrize(forward, backward, how), most)), "probs")
    scored = lexical_weights(probs, t_ef, "w_ef")
    scored = lexical_weights(scored, t_fe, "w_fe", out="f", given="e")
    log = lambda c: F.greatest(F.ln(c), F.lit(-30.0))
    feats = F.map_from_arrays(F.array(*map(F.lit, ["tm_ef", "tm_fe", "lex_ef", "lex_fe"])), F.array(log("p_ef"), log("p_fe"), log("w_ef"), log("w_fe")))
    return scratch.table(scored.select("pair_id", "f", "e", "links", feats.alias("feats")), "table"), t_ef


def augment(table: DataFrame, lexicon: DataFrame, wanted: DataFrame, k: int = 1) -> DataFrame:
    """``table`` and the first ``k`` induced translations (pair_id, f, e, position) of the words in ``wanted`` (pair_id, f)."""
    feats = F.map_from_arrays(F.array(*map(F.lit, ["tm_ef", "tm_fe", "lex_ef", "lex_fe", "is_induced"])), F.array(*[F.lit(FLOOR)] * 4, F.lit(1.0)))
    new = lexicon.where(F.col("position") <= k).join(wanted.select("pair_id", "f").distinct(), ["pair_id", "f"], "left_semi")
    new = new.join(table.select("pair_id", "f", "e"), ["pair_id", "f", "e"], "left_anti")
    return table.unionByName(new.select("pair_id", "f", "e", F.lit("0-0").alias("links"), feats.alias("feats")))


def add_mono_features(table: DataFrame, scores: DataFrame, names: list[str]) -> DataFrame:
    """``table`` with similarity scores (pair_id, f, e, names...) as further features; absent ones are 0."""
    more = F.map_from_arrays(F.array(*map(F.lit, names)), F.array(*[F.coalesce(n, F.lit(0.0)) for n in names]))
    return table.join(scores, ["pair_id", "f", "e"], "left").select("pair_id", "f", "e", "links", F.map_concat("feats", more).alias("feats"))


# --- language model -----------------------------------------------------------------------------------------------


def ngram_counts(sentences: DataFrame, order: int = 3) -> DataFrame:
    """(pair_id, gram, n) of n-grams up to ``order`` with sentence marks; a gram is its words joined by a space."""
    padded = sentences.select("pair_id", F.concat(F.array(F.lit("<s>")), "e", F.array(F.lit("</s>"))).alias("w"))
    grams = [F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - (n - 1), F.lit(1))), _slicer(n)) for n in range(1, order + 1)]
    return padded.select("pair_id", F.explode(F.flatten(F.array(*grams))).alias("g")).where("g is not null").select("pair_id", "g").groupBy("pair_id", F.col("g").alias("gram")).agg(F.count("*").alias("n"))


def _slicer(n: int):
    return lambda i: F.when(F.size("w") >= n, F.array_join(F.slice("w", i, n), " "))


class LanguageModel:
    """Interpolated estimates of orders 3, 2, 1 and uniform with fixed shares; unseen contexts leave theirs to the others."""

    SHARES = (0.6, 0.3, 0.09, 0.01)

    def __init__(self, counts: dict[str, int]):
        self.n = counts
        self.total = sum(n for g, n in counts.items() if " " not in g and g != "<s>")
        self.size = sum(1 for g in counts if " " not in g and g != "<s>") + 1
        self.context: Counter = Counter()
        for g, n in counts.items():
            if " " in g:
                self.context[g.rsplit(" ", 1)[0]] += n
        self.cache: dict[tuple[str, str, str], float] = {}

    def log_prob(self, a: str, b: str, word: str) -> float:
        key = (a, b, word)
        if key not in self.cache:
            parts = [(self.SHARES[3], 1 / self.size), (self.SHARES[2], self.n.get(word, 0) / max(1, self.total))]
            if c := self.context.get(b):
                parts.append((self.SHARES[1], self.n.get(f"{b} {word}", 0) / c))
            if c := self.context.get(f"{a} {b}"):
                parts.append((self.SHARES[0], self.n.get(f"{a} {b} {word}", 0) / c))
            p = sum(s * v for s, v in parts) / sum(s for s, _ in parts)
            self.cache[key] = math.log(p)
        return self.cache[key]


# --- search -------------------------------------------------------------------------------------------------------


def search(words: list[str], options: dict[tuple[int, int], list[tuple[tuple[str, ...], dict[str, float]]]], lm: LanguageModel, weights: dict[str, float], beam: int = 50, distortion: int = 4, kbest: int = 1) -> list[tuple[float, list[str], dict[str, float]]]:
    """Stack search over covered positions: the best translations with their scores and feature sums."""
    n = len(words)
    for i in range(n):  # unknown words pass through
        if (i, i + 1) not in options and not any(a <= i < b for a, b in options):
            options = options | {(i, i + 1): [((words[i],), {"tm_ef": FLOOR, "tm_fe": FLOOR, "lex_ef": FLOOR, "lex_fe": FLOOR})]}
    local = {}
    for span, found in options.items():
        kept = [(e, f, sum(weights.get(k, 0.0) * v for k, v in f.items()) + weights.get("words", 0.0) * len(e) + weights.get("phrases", 0.0)) for e, f in found]
        local[span] = sorted(kept, key=lambda x: -x[2])[:20]
    best = np.full((n + 1, n + 1), -1e9)
    for (a, b), found in local.items():
        best[a, b] = found[0][2]
    for width in range(2, n + 1):
        for a in range(n - width + 1):
            best[a, a + width] = max([best[a, a + width], *(best[a, m] + best[m, a + width] for m in range(a + 1, a + width))])

    def future(mask: int) -> float:
        total, a = 0.0, 0
        while a < n:
            if mask >> a & 1:
                a += 1
                continue
            b = a
            while b < n and not mask >> b & 1:
                b += 1
            total += best[a, b]
            a = b
        return total

    stacks: list[dict] = [{} for _ in range(n + 1)]
    stacks[0][(0, 0, ("<s>", "<s>"))] = [(0.0, None, (), {})]
    ahead: dict[int, float] = {}
    for covered in range(n):
        alive = sorted(stacks[covered].items(), key=lambda x: -(x[1][0][0] + ahead.setdefault(x[0][0], future(x[0][0]))))[:beam]
        for (mask, last, context), paths in alive:
            for (a, b), found in local.items():
                jump = abs(a - last)
                span = ((1 << (b - a)) - 1) << a
                if mask & span or jump > distortion and covered:
                    continue
                first = next(i for i in range(n) if not mask >> i & 1)
                if a > first and b - first > distortion + 7:
                    continue
                new = mask | span
                for e, feats, value in found:
                    x, y = context
                    lm_sum = 0.0
                    for w in e:
                        lm_sum += lm.log_prob(x, y, w)
                        x, y = y, w
                    if new == (1 << n) - 1:
                        lm_sum += lm.log_prob(x, y, "</s>")
                    gain = value + weights.get("lm", 0.0) * lm_sum - weights.get("distortion", 0.0) * jump
                    step = feats | {"lm": lm_sum, "words": float(len(e)), "phrases": 1.0, "distortion": -float(jump)}
                    key = (new, b, (x, y))
                    slot = stacks[covered + b - a].setdefault(key, [])
                    for path in paths[: max(1, kbest // 4)]:
                        slot.append((path[0] + gain, path, e, step))
                    if len(slot) > kbest:
                        slot.sort(key=lambda p: -p[0])
                        del slot[kbest:]
    ends = sorted((p for slot in stacks[n].values() for p in slot), key=lambda p: -p[0])[: max(1, kbest)]
    out = []
    for end in ends:
        feats: Counter = Counter()
        text: list[str] = []
        p = end
        while p[1] is not None:
            text = [*p[2], *text]
            feats.update(p[3])
            p = p[1]
        out.append((end[0], text, dict(feats)))
    return out


def language_of(pair: str) -> str:
    return pair.split("|")[0]


def decode(sentences: DataFrame, table: DataFrame, lm_counts: dict[str, dict[str, int]], weights: dict[str, dict[str, float]], kbest: int = 1, beam: int = 50, distortion: int = 4, most: int = 7) -> DataFrame:
    """(pair_id, sent_id, rank, score, hyp, feats) of each sentence (pair_id, sent_id, f).

    Spans of the sentences are joined with the table; a sentence and its options form one row, searched on its own.  A
    pair_id may be "pair|system": systems with tables of their own are decoded together, on the pair's language model.
    """
    spans = sentences.select("pair_id", "sent_id", F.col("f").alias("fw"), F.posexplode("f").alias("a", "_w"))
    spans = spans.select("pair_id", "sent_id", "a", F.explode(F.sequence(F.col("a") + 1, F.least(F.col("a") + most, F.size("fw")))).alias("b"), "fw")
    spans = spans.select("pair_id", "sent_id", "a", "b", F.array_join(F.slice("fw", F.col("a") + 1, F.col("b") - F.col("a")), " ").alias("f"))
    held = spans.join(table.select("pair_id", "f", "e", "feats"), ["pair_id", "f"])
    rank = F.row_number().over(Window.partitionBy("pair_id", "sent_id", "a", "b").orderBy(F.element_at("feats", "tm_ef").desc(), "e"))
    options = held.withColumn("r", rank).where("r <= 20").groupBy("pair_id", "sent_id").agg(F.collect_list(F.struct("a", "b", "e", "feats")).alias("options"))
    rows = sentences.select("pair_id", "sent_id", "f").join(options, ["pair_id", "sent_id"], "left")
    shared = sentences.sparkSession.sparkContext.broadcast((lm_counts, weights))

    def run(frames):
        models: dict[str, LanguageModel] = {}
        for pdf in frames:
            out = []
            for pair, sent, f, held in pdf.itertuples(index=False):
                spans = defaultdict(list)
                for x in held if held is not None else ():
                    spans[x["a"], x["b"]].append((tuple(x["e"].split(" ")), dict(x["feats"])))
                language = language_of(pair)
                if language not in models:
                    models[language] = LanguageModel(shared.value[0][language])
                lm = models[language]
                for r, (value, text, feats) in enumerate(search(list(f), dict(spans), lm, shared.value[1][pair], beam, distortion, kbest)):
                    out.append((pair, sent, r, value, " ".join(text), feats))
            yield pd.DataFrame(out, columns=["pair_id", "sent_id", "rank", "score", "hyp", "feats"])

    return rows.repartition(max(8, rows.sparkSession.sparkContext.defaultParallelism), "pair_id", "sent_id").mapInPandas(run, "pair_id string, sent_id string, rank int, score double, hyp string, feats map<string,double>")


# --- measures and tuning ------------------------------------------------------------------------------------------


def grams(words: list[str], n: int) -> Counter:
    return Counter(tuple(words[i : i + n]) for i in range(len(words) - n + 1))


def sentence_bleu(hyp: list[str], ref: list[str]) -> float:
    """BLEU of one sentence with one added to the counts of orders above 1."""
    logs = 0.0
    for n in range(1, 5):
        h = grams(hyp, n)
        hit = sum((h & grams(ref, n)).values())
        add = n > 1
        logs += math.log((hit + add or 1e-9) / (max(1, sum(h.values())) + add)) / 4
    return math.exp(logs + min(0.0, 1 - len(ref) / max(1, len(hyp))))


def bleu(pairs: DataFrame, most: int = 4) -> DataFrame:
    """(pair_id, bleu) of (pair_id, sent_id, hyp, ref) arrays: clipped n-gram matches summed over the corpus."""
    out = None
    for n in range(1, most + 1):
        both = _counted(pairs, "hyp", n, "h").join(_counted(pairs, "ref", n, "r"), ["pair_id", "sent_id", "g"], "left")
        rows = both.groupBy("pair_id").agg(F.sum(F.least("h", F.coalesce("r", F.lit(0)))).alias("hit"), F.sum("h").alias("all"))
        out = rows if out is None else out.unionByName(rows)
    logs = out.groupBy("pair_id").agg((F.sum(F.ln(F.col("hit") / F.col("all"))) / most).alias("l"), F.count("*").alias("orders"), F.min("hit").alias("least"))
    size = pairs.groupBy("pair_id").agg(F.sum(F.size("hyp")).alias("nh"), F.sum(F.size("ref")).alias("nr"))
    value = F.when((F.col("orders") == most) & (F.col("least") > 0), 100 * F.exp(F.col("l") + F.least(F.lit(0.0), 1 - F.col("nr") / F.col("nh")))).otherwise(0.0)
    return size.join(logs, "pair_id", "left").select("pair_id", F.round(F.coalesce(value, F.lit(0.0)), 4).alias("bleu"))


def _counted(pairs: DataFrame, c: str, n: int, name: str) -> DataFrame:
    rows = pairs.where(F.size(c) >= n).select("pair_id", "sent_id", F.explode(F.transform(F.sequence(F.lit(1), F.size(c) - (n - 1)), _grams(c, n))).alias("g"))
    return rows.groupBy("pair_id", "sent_id", "g").agg(F.count("*").alias(name))


def _grams(c: str, n: int):
    return lambda i: F.array_join(F.slice(c, i, n), " ")


START = {"tm_ef": 0.3, "tm_fe": 0.2, "lex_ef": 0.2, "lex_fe": 0.2, "lm": 0.5, "words": 0.3, "phrases": 0.1, "distortion": 0.1, "is_induced": 0.1}
START |= {f: 0.1 for f in ("phr_topic", "phr_time", "phr_ctx_crawl", "phr_ctx_ency", "lex_topic", "lex_time", "lex_ctx_crawl", "lex_ctx_ency")} | {"lex_edit": -0.1}


def tune(dev: DataFrame, table: DataFrame, lm_counts: dict, pairs: list[str], iters: int = 3, kbest: int = 30, step: float = 0.01, beam: int = 20) -> dict[str, dict[str, float]]:
    """Margin-based weights: each round decodes the dev set, moves from fear to hope per sentence, and keeps the best round.

    The dev set is small and its k-best lists come to the driver.
    """
    refs = {(r["pair_id"], r["sent_id"]): list(r["e"]) for r in dev.select("pair_id", "sent_id", "e").collect()}
    now = {p: dict(START) for p in pairs}
    summed = {p: Counter() for p in pairs}
    best = {p: (-1.0, dict(START)) for p in pairs}
    for turn in range(iters):
        lists = defaultdict(list)
        for r in decode(dev, table, lm_counts, now, kbest, beam).collect():
            lists[r["pair_id"], r["sent_id"]].append((r["rank"], r["score"], r["hyp"].split(" "), r["feats"]))
        for p in pairs:
            mine = {k: sorted(v, key=lambda x: x[0]) for k, v in sorted(lists.items()) if k[0] == p}
            first = float(np.mean([sentence_bleu(v[0][2], refs[k]) for k, v in mine.items()])) if mine else 0.0
            if first > best[p][0]:
                best[p] = (first, dict(now[p]))
            w = dict(now[p])
            for key, found in mine.items():
                rows = [(sum(w.get(n, 0.0) * v for n, v in f.items()), 10 * sentence_bleu(h, refs[key]), f) for _, _, h, f in found]
                hope, fear = max(rows, key=lambda x: x[0] + x[1]), max(rows, key=lambda x: x[0] - x[1])
                delta = {n: hope[2].get(n, 0.0) - fear[2].get(n, 0.0) for n in {*hope[2], *fear[2]}}
                norm = sum(v * v for v in delta.values())
                loss = (hope[1] - fear[1]) - (hope[0] - fear[0])
                if norm > 0 and loss > 0:
                    size = min(step, loss / norm)
                    for n, v in delta.items():
                        w[n] = w.get(n, 0.0) + size * v
            summed[p].update(w)
            now[p] = {n: v / (turn + 1) for n, v in summed[p].items()}
    return {p: best[p][1] for p in pairs}
