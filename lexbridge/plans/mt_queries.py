"""Queries of phrase induction, phrase scoring and the translation pipeline."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.functions.text import COGNATE, hash_digit, tokens
from lexbridge.operators import learn, mt
from lexbridge.operators import measures as M
from lexbridge.operators import lexicon as L
from lexbridge.operators import phrases as P
from lexbridge.operators import signals as S
from lexbridge.operators import translit as T
from lexbridge.plans import sqltext as Q
from lexbridge.plans.book import Book
from lexbridge.plans.learn_queries import _tables
from lexbridge.plans.lexicon_queries import P1, P3, _sql
from lexbridge.sources import corpora as C
from lexbridge.sources.tables import table
from lexbridge.storage import Scratch

_book = Book()
QUERIES, ORACLES = _book.queries, _book.oracles
LONGEST = 7  # words of a phrase
PHRASAL = ["phr_topic", "phr_time", "phr_ctx_crawl", "phr_ctx_ency"]
LEXICAL = ["topic", "time", "ctx_crawl", "ctx_ency", "edit"]
MONO = [*PHRASAL, *[f"lex_{m}" for m in LEXICAL]]

# --- bitext, alignment --------------------------------------------------------------------------------------------

_OOV = """seen AS (SELECT DISTINCT pair_id, unnest(f) AS w FROM bitext WHERE part = 'train'),
dev AS (SELECT pair_id, w, count(*) AS n FROM (SELECT pair_id, unnest(f) AS w FROM bitext WHERE part = 'dev') GROUP BY ALL),
marked AS (SELECT d.*, s.w IS NULL AS oov FROM dev d LEFT JOIN seen s ON d.pair_id = s.pair_id AND d.w = s.w)"""


def _oov(spark: SparkSession, sf: str, pairs: tuple[str, ...]) -> DataFrame:
    bitext = C.bitext(spark, sf, pairs)
    seen = bitext.where("part = 'train'").select("pair_id", F.explode("f").alias("w")).distinct().withColumn("s", F.lit(1))
    dev = bitext.where("part = 'dev'").select("pair_id", F.explode("f").alias("w")).groupBy("pair_id", "w").agg(F.count("*").alias("n"))
    return dev.join(seen, ["pair_id", "w"], "left").withColumn("oov", F.col("s").isNull())


@_book.add("m_oov", _sql("SELECT pair_id, w, n FROM marked WHERE oov", Q.bitext(P1), _OOV))
def m_oov(spark: SparkSession, sf: str) -> DataFrame:
    return _oov(spark, sf, P1).where("oov").select("pair_id", "w", "n")


@_book.add(
    "w_oov_stats",
    _sql("SELECT m.pair_id, (SELECT CAST(sum(len(f)) AS BIGINT) FROM bitext b WHERE b.part = 'train' AND b.pair_id = m.pair_id) AS train_words, round(avg(CASE WHEN oov THEN 1.0::DOUBLE ELSE 0 END), 6) AS type_rate, round(sum(CASE WHEN oov THEN n ELSE 0 END)::DOUBLE / sum(n), 6) AS token_rate FROM marked m GROUP BY m.pair_id", Q.bitext(P3), _OOV),
)
def w_oov_stats(spark: SparkSession, sf: str) -> DataFrame:
    rates = _oov(spark, sf, P3).groupBy("pair_id").agg(F.round(F.avg(F.col("oov").cast("double")), 6).alias("type_rate"), F.round(F.sum(F.when(F.col("oov"), F.col("n")).otherwise(0)) / F.sum("n"), 6).alias("token_rate"))
    size = C.bitext(spark, sf, P3).where("part = 'train'").groupBy("pair_id").agg(F.sum(F.size("f")).alias("train_words"))
    return size.join(rates, "pair_id").select("pair_id", "train_words", "type_rate", "token_rate")


@_book.add("m_rare", _sql("SELECT pair_id, w, count(*) AS n FROM (SELECT pair_id, unnest(f) AS w FROM bitext WHERE part = 'train') GROUP BY ALL HAVING count(*) <= 2", Q.bitext(P1)))
def m_rare(spark: SparkSession, sf: str) -> DataFrame:
    train = C.bitext(spark, sf, P1).where("part = 'train'").select("pair_id", F.explode("f").alias("w"))
    return train.groupBy("pair_id", "w").agg(F.count("*").alias("n")).where("n <= 2")


def _em_sql(e: str, f: str) -> str:
    """One round from uniform shares: table t, and links, the best source word of each word."""
    return f"""tr AS (SELECT pair_id, sent_id, {e} AS es, list_concat([''], {f}) AS fs FROM bitext WHERE part = 'train'),
te AS (SELECT pair_id, sent_id, fs, unnest(es) AS e, generate_subscripts(es, 1) - 1 AS j FROM tr),
tp AS (SELECT pair_id, sent_id, j, e, unnest(fs) AS f, generate_subscripts(fs, 1) - 2 AS i, 1.0::DOUBLE / len(fs) AS share FROM te),
tc AS (SELECT pair_id, f, e, sum(share) AS c FROM tp GROUP BY ALL),
t AS (SELECT pair_id, f, e, c / sum(c) OVER (PARTITION BY pair_id, f) AS p FROM tc),
links AS (SELECT pair_id, sent_id, i, j FROM (SELECT tp.*, row_number() OVER (PARTITION BY tp.pair_id, sent_id, j ORDER BY round(t.p, 9) DESC, i) AS r FROM tp JOIN t USING (pair_id, f, e)) WHERE r = 1 AND i >= 0)"""


@_book.add("m_em_round", _sql("SELECT pair_id, f, e, floor(p * 1000000 + 0.3777) / 1000000 AS p FROM t", Q.bitext(P1), _em_sql("e", "f")))
def m_em_round(spark: SparkSession, sf: str) -> DataFrame:
    pairs = mt.word_pairs(C.bitext(spark, sf, P1).where("part = 'train'"))
    return mt.em_round(pairs, None).select("pair_id", "f", "e", (F.floor(F.col("p") * 1000000 + 0.3777) / 1000000).alias("p"))  # shares are simple fractions, which end on the edges of plain rounding


def _both(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    bitext = Scratch(spark, "bitext").table(C.bitext(spark, sf, P1).where("part = 'train'"), "train")
    return mt.align_em(bitext, 1)[1], mt.align_em(mt.flipped(bitext), 1)[1]


_FORWARD = _sql("SELECT pair_id, sent_id, i, j FROM links", Q.bitext(P1), _em_sql("e", "f"))
_BACKWARD = _sql("SELECT pair_id, sent_id, j AS i, i AS j FROM links", Q.bitext(P1), _em_sql("f", "e"))


@_book.add("m_intersect", f"SELECT * FROM ({_FORWARD}) INTERSECT SELECT * FROM ({_BACKWARD})")
def m_intersect(spark: SparkSession, sf: str) -> DataFrame:
    return mt.symmetrize(*_both(spark, sf), "intersect").select("pair_id", "sent_id", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"))


@_book.add("m_union", f"SELECT * FROM ({_FORWARD}) UNION SELECT * FROM ({_BACKWARD})")
def m_union(spark: SparkSession, sf: str) -> DataFrame:
    return mt.symmetrize(*_both(spark, sf), "union").select("pair_id", "sent_id", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"))


@_book.add("m_grow")
def m_grow(spark: SparkSession, sf: str) -> DataFrame:
    return mt.symmetrize(*_both(spark, sf), "grow")


@_book.add("m_align_diagonal")
def m_align_diagonal(spark: SparkSession, sf: str) -> DataFrame:
    return mt.align_em(C.bitext(spark, sf, P1).where("part = 'train'"), 3, prior="diagonal")[1]


@_book.add("m_phrase_table")
def m_phrase_table(spark: SparkSession, sf: str) -> DataFrame:
    """Extraction, relative frequencies and lexical weights in both directions."""
    bitext = Scratch(spark, "bitext").table(C.bitext(spark, sf, P1).where("part = 'train'"), "train")
    return mt.phrase_table(bitext, iters=3)[0]


@_book.add("m_dictionary_from_bitext")
def m_dictionary_from_bitext(spark: SparkSession, sf: str) -> DataFrame:
    """Word translations whose share of a source word's probability is a tenth or more."""
    return mt.align_em(C.bitext(spark, sf, P1).where("part = 'train'"), 4)[0].where("f <> '' and p >= 0.1")


_GRAMS = " UNION ALL ".join(f"SELECT pair_id, list_transform(range(1, len(w) - {n - 2}), lambda i: array_to_string(w[i : i + {n - 1}], ' ')) AS gs FROM padded" for n in (1, 2, 3))


@_book.add("m_lm", _sql("SELECT pair_id, gram, count(*) AS n FROM (SELECT pair_id, unnest(gs) AS gram FROM g) GROUP BY ALL", Q.bitext(P1), "padded AS (SELECT pair_id, list_concat(['<s>'], e, ['</s>']) AS w FROM bitext WHERE part = 'train')", f"g AS ({_GRAMS})"))
def m_lm(spark: SparkSession, sf: str) -> DataFrame:
    return mt.ngram_counts(C.bitext(spark, sf, P1).where("part = 'train'"))


_BLEU = "\n".join(
    f"""h{n} AS (SELECT pair_id, sent_id, g, count(*) AS c FROM (SELECT pair_id, sent_id, unnest(list_transform(range(1, len(hyp) - {n - 2}), lambda i: array_to_string(hyp[i : i + {n - 1}], ' '))) AS g FROM hr) GROUP BY ALL),
r{n} AS (SELECT pair_id, sent_id, g, count(*) AS c FROM (SELECT pair_id, sent_id, unnest(list_transform(range(1, len(ref) - {n - 2}), lambda i: array_to_string(ref[i : i + {n - 1}], ' '))) AS g FROM hr) GROUP BY ALL),
p{n} AS (SELECT h.pair_id, ln(sum(least(h.c, coalesce(r.c, 0)))::DOUBLE / sum(h.c)) AS l FROM h{n} h LEFT JOIN r{n} r USING (pair_id, sent_id, g) GROUP BY h.pair_id),"""
    for n in (1, 2, 3, 4)
)
_HYP = f"list_transform(f, lambda w: translate(w, '{COGNATE[1]}', '{COGNATE[0]}'))"


@_book.add(
    "m_bleu",
    _sql("SELECT z.pair_id, round(100 * exp((p1.l + p2.l + p3.l + p4.l) / 4 + least(0.0::DOUBLE, 1 - nr::DOUBLE / nh)), 4) AS bleu FROM z JOIN p1 USING (pair_id) JOIN p2 USING (pair_id) JOIN p3 USING (pair_id) JOIN p4 USING (pair_id)",
         Q.bitext(P1), f"hr AS (SELECT pair_id, sent_id, {_HYP} AS hyp, e AS ref FROM bitext WHERE part = 'devtest')", _BLEU + "z AS (SELECT pair_id, sum(len(hyp)) AS nh, sum(len(ref)) AS nr FROM hr GROUP BY pair_id)"),
)
def m_bleu(spark: SparkSession, sf: str) -> DataFrame:
    """BLEU of the source sides spelled back into English, which only lack articles and have swapped words."""
    back = F.transform("f", lambda w: F.translate(w, COGNATE[1], COGNATE[0]))
    return mt.bleu(C.bitext(spark, sf, P1).where("part = 'devtest'").select("pair_id", "sent_id", back.alias("hyp"), F.col("e").alias("ref")))


# --- phrase induction and scoring ---------------------------------------------------------------------------------

def _inventory_sql(name: str, side: str) -> str:
    """{name}1 to {name}7: phrases of each length; {name}i: all of them."""
    grams = [f"{name}{n} AS (SELECT pair_id, g AS phrase, CAST({n} AS BIGINT) AS n_words, count(*) AS n FROM (SELECT pair_id, unnest(list_transform(range(1, len(ws) - {n - 2}), lambda i: array_to_string(ws[i : i + {n - 1}], ' '))) AS g FROM {side}) GROUP BY ALL HAVING count(*) >= 5)" for n in range(1, LONGEST + 1)]
    return ",\n".join(grams) + f",\n{name}i AS (" + " UNION ALL ".join(f"SELECT * FROM {name}{n}" for n in range(1, LONGEST + 1)) + ")"


_LEX = "lex AS (SELECT pair_id, f, e FROM dict JOIN targets USING (pair_id, e))"
_CASCADE = """fw AS (SELECT pair_id, phrase AS f, n_words AS nf, n AS cf, unnest(list_distinct(string_split(phrase, ' '))) AS w FROM fi),
ew AS (SELECT pair_id, phrase AS e, n_words AS ne, n AS ce, unnest(list_distinct(string_split(phrase, ' '))) AS v FROM ei),
pairs AS (SELECT fw.pair_id, fw.f, ew.e, nf, ne, cf, ce, count(DISTINCT w) AS hits FROM fw JOIN lex l ON fw.pair_id = l.pair_id AND fw.w = l.f JOIN ew ON ew.pair_id = l.pair_id AND ew.v = l.e GROUP BY ALL HAVING count(DISTINCT w)::DOUBLE / nf >= 0.5),
staged AS (SELECT pair_id, f, e, CAST(CASE WHEN abs(nf - ne) <= 1 AND abs(ln(cf / tf::DOUBLE) - ln(ce / te::DOUBLE)) <= 1.5 THEN 3 WHEN abs(nf - ne) <= 1 THEN 2 ELSE 1 END AS BIGINT) AS stage
  FROM pairs, (SELECT sum(n) AS tf FROM f1), (SELECT sum(n) AS te FROM e1))"""
_PHRASES = (Q.base(P1), _inventory_sql("f", "src"), _inventory_sql("e", "eng"), _LEX)


@_book.add("p_inventory", _sql("SELECT pair_id, phrase, n_words, n FROM ei", *_PHRASES))
def p_inventory(spark: SparkSession, sf: str) -> DataFrame:
    return P.inventory(C.comparable(C.english_lines(spark, sf), P1)[1], LONGEST)


def _phrases(spark: SparkSession, sf: str, most: int = LONGEST) -> tuple[Scratch, L.World, DataFrame, DataFrame, DataFrame]:
    scratch = Scratch(spark, "phrases")
    w = L.world(spark, sf, P1)
    f, e = scratch.table(P.inventory(w.source, most), "f"), scratch.table(P.inventory(w.english, most), "e")
    return scratch, w, f, e, scratch.table(w.dictionary.join(w.targets.select("pair_id", "e"), ["pair_id", "e"]).select("pair_id", "f", "e"), "lexicon")


def _cascade(f: DataFrame, e: DataFrame, lexicon: DataFrame) -> DataFrame:
    totals = tuple(x.where("n_words = 1").agg(F.sum("n")).first()[0] or 1 for x in (f, e))
    return P.cascade(f, e, lexicon, totals)


@_book.add("w_phrase_filters", _sql("SELECT stage, count(*) AS n FROM staged GROUP BY stage", *_PHRASES, _CASCADE))
def w_phrase_filters(spark: SparkSession, sf: str) -> DataFrame:
    _, _, f, e, lexicon = _phrases(spark, sf, LONGEST)
    return _cascade(f, e, lexicon).groupBy("stage").agg(F.count("*").alias("n"))


@_book.add("p_all_pairs", _sql("SELECT (SELECT count(*) FROM fi) * (SELECT count(*) FROM ei) AS n", *_PHRASES))
def p_all_pairs(spark: SparkSession, sf: str) -> DataFrame:
    """What an exhaustive phrase search would compare: the yardstick of the filters."""
    _, _, f, e, _ = _phrases(spark, sf, LONGEST)
    return f.agg(F.count("*").alias("a")).crossJoin(e.agg(F.count("*").alias("b"))).select((F.col("a") * F.col("b")).alias("n"))


_WORDS = "ws1 AS (SELECT l.pair_id, l.f, l.e, " + Q.edit("l.f", "l.e") + " AS edit FROM lex l)"
_LINKS = f"""two AS (SELECT pair_id, f, e, string_split(f, ' ') AS fs, string_split(e, ' ') AS es FROM staged WHERE stage = 3),
cells AS (SELECT pair_id, f, e, i - 1 AS i, fs[i] AS wf, j - 1 AS j, es[j] AS we FROM (SELECT *, unnest(range(1, len(fs) + 1)) AS i FROM two) JOIN (SELECT unnest(range(1, {LONGEST + 1})) AS j) ON j <= len(es)),
held AS (SELECT c.*, s.edit FROM cells c JOIN ws1 s ON c.pair_id = s.pair_id AND c.wf = s.f AND c.we = s.e),
one AS (SELECT * FROM held QUALIFY row_number() OVER (PARTITION BY pair_id, f, e, i ORDER BY edit DESC, j) = 1)"""


@_book.add("p_lexical", _sql("SELECT s.pair_id, s.f, s.e, count(o.i) AS n_links, round(avg(o.edit), 8) AS lex_edit FROM two s LEFT JOIN one o USING (pair_id, f, e) GROUP BY ALL", *_PHRASES, _CASCADE, _WORDS, _LINKS))
def p_lexical(spark: SparkSession, sf: str) -> DataFrame:
    """Mean spelling distance over the best links of the filtered phrase pairs."""
    _, _, f, e, lexicon = _phrases(spark, sf, LONGEST)
    scored = lexicon.withColumn("edit", F.round(S.edit_norm(S.romanize(F.col("f")), F.col("e")), 6))
    pairs = _cascade(f, e, lexicon).where("stage = 3").select("pair_id", "f", "e")
    linked = P.induce_links(pairs, scored.withColumnRenamed("edit", "score"))
    return P.lexical_scores(linked, scored, ["edit"])


@_book.add("w_phrase_scores")
def w_phrase_scores(spark: SparkSession, sf: str) -> DataFrame:
    """Phrasal and lexical similarities of the filtered phrase pairs."""
    scratch, w, f, e, lexicon = _phrases(spark, sf, LONGEST)
    pairs = scratch.table(_cascade(f, e, lexicon).where("stage = 3").select("pair_id", "f", "e"), "pairs")
    scored = lexicon.withColumn("score", F.round(S.edit_norm(S.romanize(F.col("f")), F.col("e")), 6))
    return P.similarities(scratch.table(P.induce_links(pairs, scored), "linked"), w, LONGEST)


@_book.add("p_composition")
def p_composition(spark: SparkSession, sf: str) -> DataFrame:
    _, _, f, e, lexicon = _phrases(spark, sf, LONGEST)
    one = lexicon.groupBy("pair_id", "f").agg(F.min("e").alias("e"))
    total = f.where("n_words = 1").agg(F.sum("n")).first()[0] or 1
    return P.composition_features(f, e, one, total)


def _skipped(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """Predictions for all two-word phrases of the comparable corpora, learnt from the bitext's phrases outside ``held``."""
    scratch, w, f, e, lexicon = _phrases(spark, sf, LONGEST)
    bitext = scratch.table(C.bitext(spark, sf, P1).where("part = 'train'"), "bitext")
    labels = scratch.table(P.word_by_word(mt.phrase_table(bitext, iters=3)[0]).withColumn("held", F.substring(F.md5("phrase"), 1, 1) < "4"), "labels")
    one = lexicon.join(w.words.where("part = 'train'").select("pair_id", "f"), ["pair_id", "f"], "left_semi").groupBy("pair_id", "f").agg(F.min("e").alias("e"))
    total = f.where("n_words = 1").agg(F.sum("n")).first()[0] or 1
    rows = scratch.table(P.composition_rows(P.composition_features(f, e, one, total)), "rows")
    known = rows.join(labels.where("not held"), ["pair_id", "phrase"]).withColumn("f", F.col("phrase")).withColumn("e", F.lit(""))
    predicted = P.skip_phrases(rows, learn.weights_of(learn.fit(known, P.COMPOSITION, loss="logistic")))
    return scratch.table(predicted.join(labels, ["pair_id", "phrase"], "left"), "predicted"), f, e, lexicon


@_book.add("p_skip")
def p_skip(spark: SparkSession, sf: str) -> DataFrame:
    """Two-word phrases with the probability that translating their words is enough, and whether induction skips them."""
    return _skipped(spark, sf)[0].select("pair_id", "phrase", F.round("p", 6).alias("p"), "skip", "label", "held")


@_book.add("w_skip")
def w_skip(spark: SparkSession, sf: str) -> DataFrame:
    """What skipping saves: filtered phrase pairs with and without it, and the predictor's accuracy on phrases it did not
    learn from beside that of always giving the commoner label."""
    predicted, f, e, lexicon = _skipped(spark, sf)
    skipped = predicted.where("skip").select("pair_id", "phrase")
    count = lambda x: _cascade(x, e, lexicon).where("stage = 3").agg(F.count("*")).first()[0]
    # totals of single words stay, since only two-word phrases are skipped
    every, fewer = count(f), count(f.join(skipped, ["pair_id", "phrase"], "left_anti"))
    share = F.avg(F.col("label").cast("double"))
    judged = predicted.where("held").agg(F.count("*").alias("judged"), F.avg((F.col("skip") == (F.col("label") == 1)).cast("double")).alias("accuracy"), F.greatest(share, 1 - share).alias("majority"))
    return judged.select("*", F.lit(every).alias("pairs"), F.lit(fewer).alias("pairs_with_skipping"))


# --- end to end ---------------------------------------------------------------------------------------------------


class Setting:
    """Bitext parts, tables and lexicons of one language pair for the translation experiments.

    ``n_dev`` bounds the sentences for tuning; the whole devtest part is judged.
    """

    def __init__(self, spark: SparkSession, sf: str, pair: str, last_digit: str = "2", n_dev: int = 40, noisy: bool = False):
        self.spark, self.pair = spark, pair
        self.scratch = Scratch(spark, "grid")
        sents = C.bitext(spark, sf, (pair,))
        few = lambda part, n: sents.where(F.col("part") == part).where("size(f) between 4 and 18").orderBy(F.md5("sent_id")).limit(n)
        train = sents.where(F.col("digit") <= last_digit)
        if noisy:
            other = F.coalesce(F.lead("e").over(_by_sentence()), F.col("e"))
            train = train.withColumn("e", F.when(hash_digit("noise", F.col("sent_id")) < "4", other).otherwise(F.col("e")))
        self.train = self.scratch.table(train.select("pair_id", "sent_id", "f", "e"), "train")
        self.dev = self.scratch.table(few("dev", n_dev), "dev")
        self.test = self.scratch.table(sents.where("part = 'devtest'"), "test")
        self.table, _ = mt.phrase_table(self.train, iters=4)
        self.lm = {pair: {r["gram"]: r["n"] for r in mt.ngram_counts(self.train).collect()}}  # the bitext's English side only
        self.seen = self.train.select("pair_id", F.explode("f").alias("f")).groupBy("pair_id", "f").agg(F.count("*").alias("n"))
        self.needed = self.dev.select("pair_id", F.explode("f").alias("f")).unionByName(self.test.select("pair_id", F.explode("f").alias("f"))).distinct()
        self.oov = self.scratch.table(self.needed.join(self.seen, ["pair_id", "f"], "left_anti"), "oov")

    def rare(self, most: int = 2) -> DataFrame:
        return self.oov.unionByName(self.needed.join(self.seen.where(F.col("n") <= most).select("pair_id", "f"), ["pair_id", "f"], "left_semi"))


def judge(settings: list[Setting], systems: list[dict[str, DataFrame]], tuned: bool = True) -> dict[tuple[str, str], float]:
    """BLEU of each (pair, system): all systems of all settings are tuned and decoded together, as keys of one table."""
    spark, scratch = settings[0].spark, Scratch(settings[0].spark, "systems")
    parts: dict[str, DataFrame | None] = {"dev": None, "test": None, "table": None}
    lm, keys = {}, []
    for s, tables in zip(settings, systems, strict=True):
        lm |= s.lm
        own = [f"{s.pair}|{name}" for name in tables]
        keys += own
        for name, rows in (("dev", s.dev), ("test", s.test)):
            more = rows.select(F.explode(F.array(*map(F.lit, own))).alias("pair_id"), "sent_id", "f", "e")
            parts[name] = more if parts[name] is None else parts[name].unionByName(more)
        for key, rows in zip(own, tables.values(), strict=True):
            more = rows.select(F.lit(key).alias("pair_id"), "f", "e", "feats")
            parts["table"] = more if parts["table"] is None else parts["table"].unionByName(more)
    dev, test, table = (scratch.table(parts[n], n) for n in ("dev", "test", "table"))
    weights = mt.tune(dev, table, lm, keys, iters=2, kbest=20, beam=12) if tuned else {k: dict(mt.START) for k in keys}
    out = mt.decode(test, table, lm, weights, beam=JUDGE_BEAM).where("rank = 0")
    judged = out.join(test.select("pair_id", "sent_id", "e"), ["pair_id", "sent_id"]).select("pair_id", "sent_id", F.split("hyp", " ").alias("hyp"), F.col("e").alias("ref"))
    found = {r["pair_id"]: float(r["bleu"]) for r in mt.bleu(scratch.table(judged, "judged")).collect()}
    return {tuple(k.split("|")): found.get(k, 0.0) for k in keys}


JUDGE_BEAM = 20


def _by_sentence():
    from pyspark.sql import Window

    return Window.partitionBy("pair_id").orderBy(F.md5("sent_id"))


def _lexicons(spark: SparkSession, sf: str, s: Setting, rare: bool = False) -> tuple[DataFrame, DataFrame, L.World]:
    """Ranked translations of the words that need them: by fusion and by a model trained on words the bitext has."""
    w = L.world(spark, sf, (s.pair,))
    wanted = (s.rare() if rare else s.oov).select("pair_id", "f").distinct()
    vocab = S.vocabulary(w.source).withColumnRenamed("word", "f")
    words = s.scratch.table(vocab.join(wanted, ["pair_id", "f"], "left_semi").select("pair_id", "f", "n", "rel", F.lit("test").alias("part")), "wanted")
    train = s.scratch.table(w.words.where("part = 'train'").join(s.seen.select("pair_id", "f"), ["pair_id", "f"], "left_semi"), "known")
    listed = {n: s.scratch.table(L.features(L.ranked_lists(L.signal_scores(w, x), 1000, (x, w.targets)), w, x), f"feats_{n}") for n, x in (("train", train), ("test", words))}
    models = learn.weights_of(learn.fit(learn.training_rows(listed["train"], w, train)))
    rr = sum((F.col(f"rr_{n}") for n in S.SIGNALS), F.lit(0.0))
    fused = L.positions(listed["test"].select("pair_id", "f", "e", F.round(rr / 6, 6).alias("score"))).where("position <= 20")
    return s.scratch.table(fused, "fused"), s.scratch.table(learn.score(listed["test"], models).where("position <= 20"), "supervised"), w


def source_grams(part: DataFrame, most: int = LONGEST) -> DataFrame:
    """(pair_id, f): the phrases of up to ``most`` words of source sides."""
    return part.select("pair_id", F.explode(F.flatten(F.transform(F.sequence(F.lit(1), F.lit(most)), lambda n: F.transform(F.sequence(F.lit(1), F.size("f")), lambda i: F.array_join(F.slice("f", i, n), " "))))).alias("f"))


def _mono(s: Setting, w: L.World, table: DataFrame) -> DataFrame:
    """Similarities of the table's entries that the dev and test sentences can use, extracted and induced alike."""
    grams = source_grams(s.dev).unionByName(source_grams(s.test)).distinct()
    used = s.scratch.table(table.join(grams, ["pair_id", "f"], "left_semi").select("pair_id", "f", "e", "links"), "used")
    return s.scratch.table(P.similarities(used, w, LONGEST), "similarities")


def _systems(spark: SparkSession, sf: str, pair: str, ks: tuple[int, ...]) -> tuple[Setting, dict[str, DataFrame]]:
    """A pair's setting and the tables of its systems, named "system k"; similarities are computed once for all of them."""
    s = Setting(spark, sf, pair)
    fused, supervised, w = _lexicons(spark, sf, s)
    with_words = {k: mt.augment(s.table, supervised, s.oov, k) for k in ks}
    scores = _mono(s, w, s.scratch.table(mt.augment(s.table, supervised, s.oov, max(ks)), "all_words"))
    rows = {"bitext 0": s.table, "+features 0": mt.add_mono_features(s.table, scores, MONO), "+unsupervised 1": mt.augment(s.table, fused, s.oov, 1), "+supervised 1": with_words[min(ks)]}
    return s, rows | {f"+features+supervised {k}": mt.add_mono_features(with_words[k], scores, MONO) for k in ks}


def _grid(spark: SparkSession, sf: str, pairs: tuple[str, ...], ks: tuple[int, ...]) -> DataFrame:
    made = [_systems(spark, sf, pair, ks) for pair in pairs]
    found = judge([s for s, _ in made], [tables for _, tables in made])
    rows = [(pair, *name.rsplit(" ", 1), bleu) for (pair, name), bleu in found.items()]
    return spark.createDataFrame([(p, n, int(k), b) for p, n, k, b in rows], "pair_id string, system string, k int, bleu double")


def _table_of_bleu(spark: SparkSession, sf: str, pair: str) -> DataFrame:
    """BLEU of the seven rows of a pair: bitext only, and with monolingual features, induced words, and both at K = 1, 5, 10.

    ``apart`` is the sum of the gains of features and of words by themselves, beside each row's own gain ``diff``.
    """
    grid = Scratch(spark, "grid").table(_grid(spark, sf, (pair,), (1, 5, 10)), "bleu")
    apart = M.additivity(grid, "bitext", "+features", "+supervised", "+features+supervised").select("pair_id", "apart")
    return M.deltas(grid, "bitext").join(apart, "pair_id")


for _key, _pair in (("w_translation_grid", "px_far"), ("w_translation_grid_cognate", "px_cognate"), ("w_translation_grid_script", "px_script")):
    _book.add(_key)(lambda spark, sf, pair=_pair: _table_of_bleu(spark, sf, pair))


@_book.add("w_topk_sweep")
def w_topk_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """BLEU by the number of translations added for each unknown word."""
    return M.deltas(_grid(spark, sf, ("px_far",), (1, 2, 3, 5, 10, 20)), "bitext").where("system in ('bitext', '+features+supervised')")


@_book.add("w_translit_in_translation")
def w_translit_in_translation(spark: SparkSession, sf: str) -> DataFrame:
    """BLEU of the other-script pair when unknown words get spellings: none, the best for all of them, the best for those
    that the switch expects to be transliterated.  The spelling model learns from linked page titles."""
    from lexbridge.plans.word_queries import switch_model

    s = Setting(spark, sf, "px_script")
    w = L.world(spark, sf, ("px_script",))
    titles = table(spark, sf, "pages", "html").select(tokens(F.regexp_extract("html", "<title>([^<]*)</title>", 1)).alias("e_title"))
    names = T.mine_name_pairs(titles.withColumn("f_title", C._forms("e_title", F.lit(1), C.PAIRS["px_script"]))).where("length(f) between 3 and 12 and length(e) between 3 and 12")
    model, _ = T.fit_char_model(s.scratch.table(names.orderBy(F.col("n").desc(), "f", "e").limit(1500), "names"), 4)  # a bounded training sample
    spelled = T.transliterate(s.oov.select("f").distinct(), model, T.char_lm(w.english_words), 5)
    lexicon = s.scratch.table(spelled.select(F.lit(s.pair).alias("pair_id"), "f", F.col("hyp").alias("e"), F.col("rank").alias("position")), "spelled")
    counted = s.oov.join(S.vocabulary(w.source).select("pair_id", F.col("word").alias("f"), "n"), ["pair_id", "f"], "left").fillna(1, ["n"])
    expected = T.predict_switch(T.switch_rows(counted, w.targets), switch_model(w)).where("transliterate")
    chosen = s.scratch.table(expected.select("pair_id", "f"), "chosen")
    systems = {"bitext": s.table, "+spellings": mt.augment(s.table, lexicon, s.oov, 1), "+spellings of expected names": mt.augment(s.table, lexicon, chosen, 1)}
    return spark.createDataFrame([(name, bleu) for (_, name), bleu in judge([s], [systems], tuned=False).items()], "system string, bleu double")


@_book.add("w_rare_words")
def w_rare_words(spark: SparkSession, sf: str) -> DataFrame:
    """Unknown words translated alone, and with rare ones, at K = 1, 5, 10."""
    s = Setting(spark, sf, "px_far")
    _, ranked, _ = _lexicons(spark, sf, s, rare=True)
    tables = {f"{name} {k}": mt.augment(s.table, ranked, words, k) for k in (1, 5, 10) for name, words in (("oov", s.oov), ("oov_and_rare", s.rare()))}
    out = [(*name.split(" "), bleu) for (_, name), bleu in judge([s], [tables]).items()]
    return spark.createDataFrame([(n, int(k), b) for n, k, b in out], "words string, k int, bleu double")


@_book.add("w_learning_curve")
def w_learning_curve(spark: SparkSession, sf: str) -> DataFrame:
    """BLEU over nested samples of the bitext, untuned weights throughout."""
    out = []
    for last in ("0", "2", "5", "9", "c"):
        s = Setting(spark, sf, "px_far", last)
        size = s.train.agg(F.coalesce(F.sum(F.size("f")), F.lit(0))).first()[0]
        out.append((last, size, judge([s], [{"bitext": s.table}], tuned=False)["px_far", "bitext"]))
    return spark.createDataFrame(out, "last_digit string, train_words long, bleu double")


@_book.add("w_noisy_bitext")
def w_noisy_bitext(spark: SparkSession, sf: str) -> DataFrame:
    """A quarter of the training sentences paired with another sentence's translation, as careless translators might."""
    out = [(kind, Setting(spark, sf, "px_far", noisy=noisy)) for kind, noisy in (("clean", False), ("noisy", True))]
    return spark.createDataFrame([(kind, judge([s], [{"bitext": s.table}], tuned=False)["px_far", "bitext"]) for kind, s in out], "bitext string, bleu double")


@_book.add("m_decode")
def m_decode(spark: SparkSession, sf: str) -> DataFrame:
    s = Setting(spark, sf, "px_cognate")
    return mt.decode(s.test, s.table, s.lm, {s.pair: dict(mt.START)}, kbest=5).select("pair_id", "sent_id", "rank", "score", "hyp")


@_book.add("w_conversation_pairs", f"SELECT conv_id, turn, len({Q.words('f')}) AS nf, len({Q.words('e')}) AS ne FROM (SELECT conv_id, turn, role, text AS f, lead(text) OVER w AS e, lead(role) OVER w AS r FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)) WHERE role = 'user' AND r = 'assistant'")
def w_conversation_pairs(spark: SparkSession, sf: str) -> DataFrame:
    """Each user turn with the assistant turn after it, as a smoke bitext."""
    from pyspark.sql import Window

    by = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    turns = table(spark, sf, "conversations", "conv_id", "turn", "role", "text").select("conv_id", "turn", "role", F.col("text").alias("f"), F.lead("text").over(by).alias("e"), F.lead("role").over(by).alias("r"))
    return turns.where("role = 'user' and r = 'assistant'").select("conv_id", "turn", F.size(tokens(F.col("f"))).cast("long").alias("nf"), F.size(tokens(F.col("e"))).cast("long").alias("ne"))


@_book.add("w_part_word_edit", _sql(f"SELECT a.w AS f, b.w AS e, {Q.edit('a.w', 'b.w')} AS edit FROM v a JOIN v b ON a.w < b.w WHERE {Q.edit('a.w', 'b.w')} <= 0.5", f"v AS (SELECT DISTINCT unnest({Q.words('p_name')}) AS w FROM part)"))
def w_part_word_edit(spark: SparkSession, sf: str) -> DataFrame:
    """Near spellings among the words of part names."""
    v = table(spark, sf, "part", "p_name").select(F.explode(tokens(F.col("p_name"))).alias("w")).distinct()
    a, b = v.select(F.col("w").alias("f")), v.select(F.col("w").alias("e"))
    return a.join(F.broadcast(b), F.col("f") < F.col("e")).select("f", "e", F.round(S.edit_norm(F.col("f"), F.col("e")), 6).alias("edit")).where("edit <= 0.5")



