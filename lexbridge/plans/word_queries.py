"""Queries of transliteration and of word and phrase vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.functions.text import tokens
from lexbridge.operators import lexicon as L
from lexbridge.operators import signals as S
from lexbridge.operators import translit as T
from lexbridge.operators import vectors as V
from lexbridge.plans import sqltext as Q
from lexbridge.plans.book import Book
from lexbridge.plans.lexicon_queries import P1, _sql
from lexbridge.sources import corpora as C
from lexbridge.sources.tables import table
from lexbridge.storage import Scratch

_book = Book()
QUERIES, ORACLES = _book.queries, _book.oracles
SCRIPT = ("px_script",)


def _names(spark: SparkSession, sf: str) -> tuple[L.World, DataFrame]:
    w = L.world(spark, sf, SCRIPT)
    pairs = w.dictionary.where("length(e) between 3 and 9 and f rlike '^[а-я]+$'").where(C.is_name(F.col("e")))
    return w, pairs.select("f", "e", F.lit(1).alias("n"))


@_book.add("t_pairs", _sql(f"SELECT f, e, count(*) AS n FROM (SELECT unnest(w) AS e, unnest(list_transform(w, lambda x: {Q.form('x', '1', 'px_cognate')})) AS f FROM t) GROUP BY ALL", f"t AS (SELECT {Q.words('regexp_extract(html, ' + chr(39) + '<title>([^<]*)</title>' + chr(39) + ', 1)')} AS w FROM pages)"))
def t_pairs(spark: SparkSession, sf: str) -> DataFrame:
    """Word pairs of linked titles; the other language's page carries the title in its own spelling."""
    titles = table(spark, sf, "pages", "html").select(tokens(F.regexp_extract("html", "<title>([^<]*)</title>", 1)).alias("e_title"))
    return T.mine_name_pairs(titles.withColumn("f_title", C._forms("e_title", F.lit(1), C.PAIRS["px_cognate"])))


@_book.add("t_char_lm", _sql("SELECT gram, CAST(sum(n) AS BIGINT) AS n FROM (SELECT unnest(list_transform(range(1, length(w) - 1), lambda i: substr(w, i, 3))) AS gram, n FROM (SELECT '^^' || word || '$' AS w, n FROM vocab_e)) GROUP BY ALL", Q.base(P1)))
def t_char_lm(spark: SparkSession, sf: str) -> DataFrame:
    return T.char_lm(S.vocabulary(C.comparable(C.english_lines(spark, sf), P1)[1]))


def _spelled(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    scratch = Scratch(spark, "translit")
    w, pairs = _names(spark, sf)
    pairs = scratch.table(pairs, "pairs")
    held_out = F.substring(F.md5("f"), 1, 1) < "4"
    train = pairs.where(~held_out).orderBy(F.md5("e")).limit(1500)  # a bounded training sample
    model, _ = T.fit_char_model(train, 4)
    vocab = scratch.table(S.vocabulary(w.english), "vocab")
    test = scratch.table(pairs.where(held_out).select("f", "e"), "test")
    return scratch.table(T.transliterate(test.select("f").distinct(), model, T.char_lm(vocab), 5), "hyps"), vocab, test


@_book.add("w_translit")
def w_translit(spark: SparkSession, sf: str) -> DataFrame:
    """Held-out names: share spelled right at the first place and among five."""
    hyps, _, test = _spelled(spark, sf)
    right = hyps.join(test.withColumnRenamed("e", "hyp"), ["f", "hyp"]).groupBy("f").agg(F.min("rank").alias("best"))
    return test.select("f").distinct().join(right, "f", "left").agg(F.count("*").alias("n"), F.avg((F.coalesce("best", F.lit(99)) <= 1).cast("double")).alias("top_1"), F.avg(F.col("best").isNotNull().cast("double")).alias("top_5"))


@_book.add("t_match")
def t_match(spark: SparkSession, sf: str) -> DataFrame:
    hyps, vocab, _ = _spelled(spark, sf)
    return T.match_vocabulary(hyps, vocab)


@_book.add("t_likelihood")
def t_likelihood(spark: SparkSession, sf: str) -> DataFrame:
    _, pairs = _names(spark, sf)
    _, history = T.fit_char_model(pairs.orderBy(F.md5("e")).limit(400), 5)
    return spark.createDataFrame([(i, float(v)) for i, v in enumerate(history)], "round int, log_likelihood double")


@_book.add("t_copy", _sql("SELECT DISTINCT f, f AS e FROM words WHERE regexp_matches(f, '^[a-z]+$')", Q.base(P1)))
def t_copy(spark: SparkSession, sf: str) -> DataFrame:
    return T.copy_through(L.world(spark, sf, P1).words.select("f").distinct())


_SWITCH = r"SELECT f, round(avg(c), 6) AS capital, length(f) AS length, count(*) AS n FROM (SELECT lower(w) AS f, CASE WHEN substr(w, 1, 1) = upper(substr(w, 1, 1)) AND substr(w, 1, 1) <> lower(substr(w, 1, 1)) THEN 1.0::DOUBLE ELSE 0 END AS c FROM (SELECT unnest(regexp_extract_all(text, '\p{L}+')) AS w FROM documents WHERE lang = 'en')) WHERE f IN (SELECT e FROM targets) GROUP BY f"


@_book.add("t_switch_features", _sql(_SWITCH, Q.base(P1)))
def t_switch_features(spark: SparkSession, sf: str) -> DataFrame:
    words = L.world(spark, sf, P1).targets.select(F.col("e").alias("f"))
    return T.switch_features(words, table(spark, sf, "documents", "lang", "text").where("lang = 'en'").select("text"))


def switch_model(w: L.World) -> dict[str, dict[str, float]]:
    """Weights of the transliterate-or-translate model, from the training third of the dictionary only."""
    from lexbridge.operators import learn

    rows = T.switch_rows(w.words.where("part = 'train'").select("pair_id", "f", "n"), w.targets)
    gold = w.dictionary.groupBy("pair_id", "f").agg(F.min("e").alias("e")).withColumn("label", C.is_name(F.col("e")).cast("int"))
    return learn.weights_of(learn.fit(rows.join(gold, ["pair_id", "f"]), T.SWITCH, loss="logistic"))


def _switched(spark: SparkSession, sf: str) -> DataFrame:
    w = L.world(spark, sf, SCRIPT)
    rows = T.switch_rows(w.words.where("part = 'test'").select("pair_id", "f", "n"), w.targets)
    return T.predict_switch(rows, switch_model(w)).join(w.dictionary.groupBy("pair_id", "f").agg(F.min(C.is_name(F.col("e")).cast("int")).alias("label")), ["pair_id", "f"])


@_book.add("t_switch")
def t_switch(spark: SparkSession, sf: str) -> DataFrame:
    """Transliterate or translate: predictions for the test third by a logistic model of surface features, no tagger; no
    feature sees a translation."""
    return _switched(spark, sf).select("pair_id", "f", F.round("p", 6).alias("p"), "transliterate", "label")


@_book.add("w_switch")
def w_switch(spark: SparkSession, sf: str) -> DataFrame:
    """Accuracy of the switch on the test third, beside always guessing the commoner kind."""
    right = (F.col("transliterate") == (F.col("label") == 1)).cast("double")
    share = F.avg(F.col("label").cast("double"))
    return _switched(spark, sf).groupBy("pair_id").agg(F.count("*").alias("n"), F.avg(right).alias("accuracy"), F.greatest(share, 1 - share).alias("majority"))


# --- vectors ------------------------------------------------------------------------------------------------------


def _cells(spark: SparkSession, sf: str) -> tuple[L.World, DataFrame, DataFrame]:
    """Context counts of frequent words of both sides over English context words."""
    w = L.world(spark, sf, P1)
    f, e = w.words.select("pair_id", F.col("f").alias("word")), w.targets.select("pair_id", F.col("e").alias("word"))
    seed = L.seed_dictionary(w)
    a, b = S.context_signatures(w.source, w.english, f, e, seed, "ency")
    tag = lambda x, s: x.select(F.concat(F.lit(s), "word").alias("word"), "key", "c")
    return w, V.ppmi(tag(a, "f:").unionByName(tag(b, "e:"))), seed


@_book.add("e_joint")
def e_joint(spark: SparkSession, sf: str) -> DataFrame:
    """Vectors of both languages in one space."""
    return V.factorize(_cells(spark, sf)[1], 16, 3)


@_book.add("e_alternate")
def e_alternate(spark: SparkSession, sf: str) -> DataFrame:
    _, cells, seed = _cells(spark, sf)
    a, b = F.concat(F.lit("f:"), "f"), F.concat(F.lit("e:"), "e")
    partners = seed.select(a.alias("a"), b.alias("b")).unionByName(seed.select(b.alias("a"), a.alias("b")))
    keyed = cells.withColumn("key", F.concat(F.lit("e:"), "key"))
    return V.alternate(keyed, partners, 16, 3)


@_book.add("e_word2vec")
def e_word2vec(spark: SparkSession, sf: str) -> DataFrame:
    """The library's vectors of one language."""
    from pyspark.ml.feature import Word2Vec
    from pyspark.ml.functions import vector_to_array

    lines = C.english_lines(spark, sf).select("ws")
    return Word2Vec(vectorSize=16, minCount=5, maxIter=1, seed=3, inputCol="ws", outputCol="v", numPartitions=4).fit(lines).getVectors().select("word", vector_to_array("vector").alias("vec"))


@_book.add("w_joint_accuracy")
def w_joint_accuracy(spark: SparkSession, sf: str) -> DataFrame:
    """Test words whose translation is among the ten nearest English words of the joint space."""
    scratch = Scratch(spark, "joint")
    w, cells, _ = _cells(spark, sf)
    vectors = scratch.table(V.factorize(cells, 32, 3).withColumn("id", F.xxhash64("word")), "vectors")
    test = w.words.where("part = 'test'").select("f", F.concat(F.lit("f:"), "f").alias("word"))
    queries = test.join(vectors, "word").select(F.col("id").alias("q"), "vec", "f")
    found = V.nearest(queries, vectors.where("word like 'e:%'"), 10).join(vectors.select("id", F.substring("word", 3, 99).alias("e")), "id")
    hits = found.join(queries.select("q", "f"), "q").join(w.dictionary.select("f", "e"), ["f", "e"], "left_semi").select("f").distinct().withColumn("h", F.lit(1.0))
    return test.join(hits, "f", "left").agg(F.count("*").alias("n"), F.avg(F.coalesce("h", F.lit(0.0))).alias("top_10"))


_DOT = "list_dot_product(a.v, b.v) / (sqrt(list_dot_product(a.v, a.v)) * sqrt(list_dot_product(b.v, b.v)))"


@_book.add("w_vector_knn", f"SELECT q, id, score, rank FROM (SELECT q, id, score, row_number() OVER (PARTITION BY q ORDER BY score DESC, id) AS rank FROM (SELECT a.vec_id AS q, b.vec_id AS id, round({_DOT}, 6) AS score FROM (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings WHERE vec_id % 100 = 0) a JOIN (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings) b ON a.vec_id <> b.vec_id)) WHERE rank <= 10")
def w_vector_knn(spark: SparkSession, sf: str) -> DataFrame:
    vectors = table(spark, sf, "embeddings", "vec_id", "embedding").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"))
    found = V.nearest(vectors.where("id % 100 = 0").withColumnRenamed("id", "q"), vectors, 10)
    return found.select("q", "id", "score", F.col("rank").cast("long").alias("rank"))


@_book.add("e_knn_agreement", "SELECT count(*) AS n, CAST(sum(CASE WHEN x.label = y.label THEN 1 ELSE 0 END) AS BIGINT) AS agree FROM (" + f"SELECT q, id FROM (SELECT a.vec_id AS q, b.vec_id AS id, row_number() OVER (PARTITION BY a.vec_id ORDER BY round({_DOT}, 6) DESC, b.vec_id) AS rank FROM (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings WHERE vec_id % 100 = 0) a JOIN (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings) b ON a.vec_id <> b.vec_id) WHERE rank <= 10" + ") r JOIN embeddings x ON x.vec_id = r.q JOIN embeddings y ON y.vec_id = r.id")
def e_knn_agreement(spark: SparkSession, sf: str) -> DataFrame:
    """How many neighbours share the label of their query."""
    labels = table(spark, sf, "embeddings", "vec_id", "label")
    found = w_vector_knn(spark, sf).join(labels.select(F.col("vec_id").alias("q"), F.col("label").alias("x")), "q").join(labels.select(F.col("vec_id").alias("id"), F.col("label").alias("y")), "id")
    return found.agg(F.count("*").alias("n"), F.sum((F.col("x") == F.col("y")).cast("long")).alias("agree"))


@_book.add("e_centroid", "SELECT label, k, round(avg(x), 6) AS x FROM (SELECT label, unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) - 1 AS k FROM embeddings) GROUP BY ALL")
def e_centroid(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "embeddings", "label", "embedding").select("label", F.posexplode("embedding").alias("k", "x"))
    return rows.groupBy("label", F.col("k").cast("long").alias("k")).agg(F.round(F.avg(F.col("x").cast("double")), 6).alias("x"))


@_book.add("e_compose")
def e_compose(spark: SparkSession, sf: str) -> DataFrame:
    """Mean vectors of frequent two-word phrases."""
    from lexbridge.operators.phrases import inventory

    scratch = Scratch(spark, "compose")
    w, cells, _ = _cells(spark, sf)
    vectors = scratch.table(V.factorize(cells, 8, 2).where("word like 'e:%'").select(F.substring("word", 3, 99).alias("word"), "vec"), "vectors")
    return V.compose(inventory(w.english, 2).where("n_words = 2").select("phrase"), vectors, "mean")


@_book.add("w_embedding_signal")
def w_embedding_signal(spark: SparkSession, sf: str) -> DataFrame:
    """Accuracy with the joint space's cosines as a seventh signal: of fusion and of the supervised model, without and with."""
    from lexbridge.operators import learn

    scratch = Scratch(spark, "seventh")
    w, cells, _ = _cells(spark, sf)
    vectors = scratch.table(V.factorize(cells, 32, 3).withColumn("id", F.xxhash64("word")), "vectors")
    words = {p: w.words.where(F.col("part") == p) for p in ("train", "test")}
    lists, seventh, feats = {}, {}, {}
    for p, some in words.items():
        lists[p] = scratch.table(L.ranked_lists(L.signal_scores(w, some), 1000, (some, w.targets)), f"lists_{p}")
        seventh[p] = scratch.table(_near_words(some, vectors), f"near_{p}")
        feats[p] = L.features(lists[p], w, some)
    rows = learn.training_rows(feats["train"], w, words["train"])
    more = [*L.FEATURES, "embedding", "rr_embedding"]
    ranked = {
        "fusion, six signals": L.fusion(lists["test"], 6),
        "fusion, seven signals": L.fusion(lists["test"].unionByName(seventh["test"]), 7),
        "embedding alone": L.positions(seventh["test"].select("pair_id", "f", "e", "score")),
        "supervised, without": learn.score(feats["test"], learn.weights_of(learn.fit(rows))),
        "supervised, with": learn.score(_with_seventh(feats["test"], seventh["test"]), learn.weights_of(learn.fit(_with_seventh(rows, seventh["train"]), more))),
    }
    out = None
    for name, r in ranked.items():
        row = L.topk_accuracy(r.where("position <= 10"), words["test"], w.dictionary).withColumn("ranking", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def _near_words(words: DataFrame, vectors: DataFrame, n: int = 100) -> DataFrame:
    """The seventh signal's lists (pair_id, f, e, signal, score, rank): each word's ``n`` nearest English words."""
    queries = words.select("pair_id", "f", F.concat(F.lit("f:"), "f").alias("word")).join(vectors, "word").select(F.col("id").alias("q"), "vec", "pair_id", "f")
    found = V.nearest(queries, vectors.where("word like 'e:%'"), n).join(vectors.select("id", F.substring("word", 3, 99).alias("e")), "id")
    return found.join(queries.select("q", "pair_id", "f"), "q").select("pair_id", "f", "e", F.lit("embedding").alias("signal"), "score", "rank")


def _with_seventh(feats: DataFrame, near: DataFrame) -> DataFrame:
    extra = near.select("pair_id", "f", "e", F.col("score").alias("embedding"), (1.0 / F.col("rank")).alias("rr_embedding"))
    return feats.join(extra, ["pair_id", "f", "e"], "left").fillna(0.0, ["embedding", "rr_embedding"])


def _phrase_space(spark: SparkSession, sf: str, dim: int = 16) -> tuple[Scratch, L.World, DataFrame]:
    """Vectors of frequent words and phrases of both languages (id, side, phrase, n_words, vec) in one space: encyclopedia
    contexts, the source side's translated through the seed dictionary."""
    from lexbridge.operators import phrases as P

    scratch = Scratch(spark, "phrase-space")
    w = L.world(spark, sf, P1)
    keys = w.seed.select("pair_id", F.col("e").alias("key")).distinct()
    cells, listed = None, None
    for tag, side in (("f:", w.source), ("e:", w.english)):
        known = scratch.table(P.inventory(side, 3), f"known_{tag[0]}")
        units = P.occurrences(side.where("corpus = 'ency'"), known, 3)
        raw = units.select("pair_id", "word", F.explode("around").alias("key")).groupBy("pair_id", "word", "key").agg(F.count("*").cast("double").alias("c"))
        raw = S.project_context(raw, w.seed) if tag == "f:" else raw.join(keys, ["pair_id", "key"], "left_semi")
        rows = raw.select(F.concat(F.lit(tag), "word").alias("word"), "key", "c")
        names = known.select(F.concat(F.lit(tag), "phrase").alias("word"), F.lit(tag[0]).alias("side"), "phrase", "n_words")
        cells = rows if cells is None else cells.unionByName(rows)
        listed = names if listed is None else listed.unionByName(names)
    vectors = V.factorize(V.ppmi(cells), dim, 3).join(listed, "word")
    return scratch, w, scratch.table(vectors.select(F.xxhash64("word").alias("id"), "side", "phrase", "n_words", "vec"), "vectors")


def _found_phrases(vectors: DataFrame, dim: int = 16) -> DataFrame:
    f, e = vectors.where("side = 'f'"), vectors.where("side = 'e'")
    found = V.search(f.select(F.col("id").alias("q"), "vec"), e.select("id", "vec"), dim)
    return found.join(f.select(F.col("id").alias("q"), F.col("phrase").alias("f"), "n_words"), "q").join(e.select("id", F.col("phrase").alias("e")), "id").select("f", "n_words", "e", "score", "rank")


@_book.add("p_vector_search")
def p_vector_search(spark: SparkSession, sf: str) -> DataFrame:
    """The ten nearest English phrases of each frequent source phrase of up to three words, by vectors of whole phrases."""
    return _found_phrases(_phrase_space(spark, sf)[2])


@_book.add("w_vector_search")
def w_vector_search(spark: SparkSession, sf: str) -> DataFrame:
    """By phrase length: phrases searched, and the share for which a word of the ten found phrases translates each of their words."""
    _, w, vectors = _phrase_space(spark, sf)
    found = _found_phrases(vectors)
    spread = found.select("f", "n_words", "e", F.explode(F.array_distinct(F.split("f", " "))).alias("wf"), F.split("e", " ").alias("we"))
    right = spread.join(w.dictionary.select(F.col("f").alias("wf"), F.col("e").alias("v")), "wf").where(F.array_contains("we", F.col("v")))
    best = right.groupBy("f", "e").agg(F.count_distinct("wf").alias("hits")).join(found.select("f", "e", F.size(F.array_distinct(F.split("f", " "))).alias("need")), ["f", "e"]).where("hits = need").select("f").distinct().withColumn("hit", F.lit(1.0))
    searched = vectors.where("side = 'f'").select(F.col("phrase").alias("f"), "n_words")
    return searched.join(best, "f", "left").groupBy("n_words").agg(F.count("*").alias("n"), F.avg(F.coalesce("hit", F.lit(0.0))).alias("covered"))


@_book.add("e_compose_learned")
def e_compose_learned(spark: SparkSession, sf: str) -> DataFrame:
    """Mean cosine of composed with observed vectors of two-word English phrases outside the fitted ones: by the mean of
    the words, and by learned matrices."""
    scratch, _, vectors = _phrase_space(spark, sf)
    e = vectors.where("side = 'e'")
    e = e.withColumn("vec", V.unit("vec"))  # composition is judged by direction
    word = lambda c, v: e.where("n_words = 1").select(F.col("phrase").alias(c), F.col("vec").alias(v))
    two = e.where("n_words = 2").select("phrase", F.col("vec").alias("v"), F.split("phrase", " ")[0].alias("a"), F.split("phrase", " ")[1].alias("b"))
    rows = scratch.table(two.join(word("a", "x"), "a").join(word("b", "y"), "b").withColumn("held", F.substring(F.md5("phrase"), 1, 1) < "4"), "two")
    left, right = V.learn_composition(rows.where("not held"), 16)
    judged = V.compose_learned(rows.where("held"), left, right).withColumn("mean", F.zip_with("x", "y", lambda s, t: (s + t) / 2))
    return judged.agg(F.count("*").alias("n"), F.avg(V.cosine("v", "mean")).alias("by_mean"), F.avg(V.cosine("v", "composed")).alias("by_learned"))
