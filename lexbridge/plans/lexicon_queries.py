"""Queries of corpus preparation, signals, candidate search, fusion and features."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexbridge.operators import blocks
from lexbridge.operators import lexicon as L
from lexbridge.operators import signals as S
from lexbridge.plans import sqltext as Q
from lexbridge.plans.book import Book
from lexbridge.sources import corpora as C
from lexbridge.sources.tables import table

_book = Book()
QUERIES, ORACLES = _book.queries, _book.oracles
P1, P3, P5 = ("px_cognate",), C.DEFAULT, tuple(C.PAIRS)


def _sql(body: str, *ctes: str) -> str:
    return "WITH " + ",\n".join(ctes) + "\n" + body


# --- corpus preparation -------------------------------------------------------------------------------------------


@_book.add("c_tokens", f"SELECT lang, count(*) AS n_tokens, count(DISTINCT w) AS n_types FROM (SELECT lang, unnest({Q.words('text')}) AS w FROM documents) GROUP BY lang")
def c_tokens(spark: SparkSession, sf: str) -> DataFrame:
    counts = table(spark, sf, "documents", "lang", "text").select("lang", F.explode(C.tokens(F.col("text"))).alias("w")).groupBy("lang", "w").agg(F.count("*").alias("n"))
    return counts.groupBy("lang").agg(F.sum("n").alias("n_tokens"), F.count("*").alias("n_types"))


@_book.add("c_corpus_size", f"SELECT lang, source, CAST(sum(len({Q.words('text')})) AS BIGINT) AS n_tokens FROM documents WHERE text IS NOT NULL GROUP BY ALL")
def c_corpus_size(spark: SparkSession, sf: str) -> DataFrame:
    docs = table(spark, sf, "documents", "lang", "source", "text").where("text is not null")
    return docs.groupBy("lang", "source").agg(F.sum(F.size(C.tokens(F.col("text")))).alias("n_tokens"))


@_book.add("c_vocabulary", _sql("SELECT pair_id, word, n, round(rel, 9) AS rel FROM vocab_e", Q.base(P1)))
def c_vocabulary(spark: SparkSession, sf: str) -> DataFrame:
    _, english = C.comparable(C.english_lines(spark, sf), P1)
    return S.vocabulary(english).select("pair_id", "word", "n", F.round("rel", 9).alias("rel"))


@_book.add("c_source_words", _sql("SELECT pair_id, f, n, part FROM words", Q.base(P3)))
def c_source_words(spark: SparkSession, sf: str) -> DataFrame:
    return L.world(spark, sf).words.select("pair_id", "f", "n", "part")


@_book.add("c_candidates", _sql("SELECT pair_id, e, n FROM targets", Q.base(P3)))
def c_candidates(spark: SparkSession, sf: str) -> DataFrame:
    return L.world(spark, sf).targets.select("pair_id", "e", "n")


@_book.add("c_split_sizes", _sql("SELECT pair_id, part, count(*) AS n FROM words GROUP BY ALL", Q.base(P5)))
def c_split_sizes(spark: SparkSession, sf: str) -> DataFrame:
    return L.world(spark, sf, P5).words.groupBy("pair_id", "part").agg(F.count("*").alias("n"))


@_book.add("c_dictionary", _sql("SELECT pair_id, f, e FROM dict", Q.base(P5)))
def c_dictionary(spark: SparkSession, sf: str) -> DataFrame:
    lines = C.english_lines(spark, sf)
    return C.true_dictionary(C.comparable(lines, P5)[1], P5)


@_book.add("c_dated", _sql("SELECT doc_id, CAST(day AS VARCHAR) AS day FROM days", Q.base(P1)))
def c_dated(spark: SparkSession, sf: str) -> DataFrame:
    return C.dated(table(spark, sf, "documents", "doc_id"), table(spark, sf, "events", "event_id", "ts")).select("doc_id", F.col("day").cast("string").alias("day"))


@_book.add("c_dedup_docs", "SELECT lang, count(*) AS n_docs, count(DISTINCT text) AS n_texts FROM documents WHERE text IS NOT NULL GROUP BY lang")
def c_dedup_docs(spark: SparkSession, sf: str) -> DataFrame:
    docs = table(spark, sf, "documents", "doc_id", "text", "lang").where("text is not null")
    texts = docs.groupBy("lang", F.md5("text").alias("h")).agg(F.count("*").alias("n"))
    return texts.groupBy("lang").agg(F.sum("n").alias("n_docs"), F.count("*").alias("n_texts"))


@_book.add(
    "c_pages_text",
    r"""SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, trim(regexp_replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '\s+', ' ', 'g')) AS title FROM pages""",
)
def c_pages_text(spark: SparkSession, sf: str) -> DataFrame:
    pages = table(spark, sf, "pages", "page_id", "url", "html")
    title = F.trim(F.regexp_replace(F.regexp_extract("html", "<title>([^<]*)</title>", 1), r"\s+", " "))
    return pages.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), title.alias("title"))


# --- signals ------------------------------------------------------------------------------------------------------

_DEV = "dev"


def _dev(spark: SparkSession, sf: str, pairs: tuple[str, ...] = P1) -> tuple[L.World, DataFrame]:
    w = L.world(spark, sf, pairs)
    return w, w.words.where("part = 'dev'")


def _signal(key: str, name: str, pairs: tuple[str, ...] = P1) -> None:
    sql = _sql(f"SELECT pair_id, f, e, score FROM s_{name}", Q.base(pairs), Q.signatures(_DEV), Q.scores(_DEV, (name,)))

    @_book.add(key, sql)
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return L.signal_scores(*_dev(spark, sf, pairs), (name,))[name]


for _key, _name in (("s_topic", "ency_topic"), ("s_time", "crawl_time"), ("s_ctx_crawl", "crawl_context"), ("s_ctx_ency", "ency_context"), ("s_freq", "freq"), ("s_edit", "edit")):
    _signal(_key, _name)
_signal("s_edit_romanized", "edit", ("px_script",))


@_book.add("s_time_week", _sql("SELECT pair_id, f, e, score FROM s_crawl_time", Q.base(P1), Q.signatures(_DEV, "week"), Q.scores(_DEV, ("crawl_time",))))
def s_time_week(spark: SparkSession, sf: str) -> DataFrame:
    w, words = _dev(spark, sf)
    keep_f, keep_e = words.select("pair_id", F.col("f").alias("word")), w.targets.select("pair_id", F.col("e").alias("word"))
    return blocks.cosine(S.temporal_signature(w.source, keep_f, w.days, "week"), S.temporal_signature(w.english, keep_e, w.days, "week"))


def _topics(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    w, words = _dev(spark, sf)
    keep_f, keep_e = words.select("pair_id", F.col("f").alias("word")), w.targets.select("pair_id", F.col("e").alias("word"))
    return S.topic_signature(w.source, keep_f, w.linked), S.topic_signature(w.english, keep_e, w.linked)


def _overlap(key: str, metric: str, value: str) -> None:
    body = f"""SELECT pair_id, f, e, round({value}, 6) AS score FROM (
      SELECT a.pair_id, a.word AS f, b.word AS e, sum(least(a.c, b.c)) AS m FROM topic_f a JOIN topic_e b ON a.pair_id = b.pair_id AND a.key = b.key GROUP BY ALL)
      JOIN (SELECT word AS f, sum(c) AS nx FROM topic_f GROUP BY ALL) USING (f) JOIN (SELECT word AS e, sum(c) AS ny FROM topic_e GROUP BY ALL) USING (e) WHERE round({value}, 6) > 0"""

    @_book.add(key, _sql(body, Q.base(P1), Q.signatures(_DEV)))
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return S.sparse_cosine(*_topics(spark, sf), metric)


_overlap("s_jaccard", "jaccard", "m / (nx + ny - m)")
_overlap("s_dice", "dice", "2 * m / (nx + ny)")

_IDF = """t{0} AS (SELECT x.pair_id, x.word, x.key, x.c * ln(n / d) AS c FROM topic_{0} x JOIN (SELECT count(DISTINCT word) AS n FROM topic_{0}) ON true
  JOIN (SELECT key, count(*) AS d FROM topic_{0} GROUP BY key) k ON x.key = k.key),
v{0} AS (SELECT *, c / sqrt(sum(c * c) OVER (PARTITION BY word)) AS unit FROM t{0})"""
_TFIDF = "SELECT pair_id, f, e, round(x, 6) AS score FROM (SELECT a.pair_id, a.word AS f, b.word AS e, sum(a.unit * b.unit) AS x FROM vf a JOIN ve b ON a.key = b.key GROUP BY ALL) WHERE round(x, 6) > 0"


@_book.add("s_tfidf", _sql(_TFIDF, Q.base(P1), Q.signatures(_DEV), _IDF.format("f"), _IDF.format("e")))
def s_tfidf(spark: SparkSession, sf: str) -> DataFrame:
    a, b = _topics(spark, sf)
    return S.sparse_cosine(S.weigh_idf(a), S.weigh_idf(b))


@_book.add("s_same", _sql("SELECT pair_id, word FROM vocab_f WHERE (pair_id, word) IN (SELECT pair_id, word FROM vocab_e)", Q.base(P3)))
def s_same(spark: SparkSession, sf: str) -> DataFrame:
    source, english = C.comparable(C.english_lines(spark, sf))
    return S.vocabulary(source).select("pair_id", "word").join(S.vocabulary(english).select("pair_id", "word"), ["pair_id", "word"], "left_semi")


@_book.add("s_rr", _sql("SELECT pair_id, f, e, round(1.0::DOUBLE / rank, 6) AS rr FROM lists", Q.base(P1), Q.signatures(_DEV), Q.scores(_DEV, ("ency_topic",)), Q.lists(("ency_topic",))))
def s_rr(spark: SparkSession, sf: str) -> DataFrame:
    lists = L.ranked_lists(L.signal_scores(*_dev(spark, sf), ("ency_topic",)))
    return lists.select("pair_id", "f", "e", F.round(1.0 / F.col("rank"), 6).alias("rr"))


# --- candidate search ---------------------------------------------------------------------------------------------

_ALL = (Q.base(P1), Q.signatures("test"), Q.scores("test"), Q.lists())


def _test(spark: SparkSession, sf: str, pairs: tuple[str, ...] = P1, names: tuple[str, ...] = tuple(S.SIGNALS), n: int = 1000) -> tuple[L.World, DataFrame, DataFrame]:
    w = L.world(spark, sf, pairs)
    words = w.words.where("part = 'test'")
    return w, words, L.ranked_lists(L.signal_scores(w, words, names), n, (words, w.targets))


def _fused(spark: SparkSession, sf: str, pairs: tuple[str, ...], names: tuple[str, ...] = tuple(S.SIGNALS), n: int | tuple[int, ...] = 1000, most: int | None = None) -> tuple[L.World, DataFrame, DataFrame]:
    """Test words with their candidates in the order of fusion, a row a word."""
    w = L.world(spark, sf, pairs)
    words = w.words.where("part = 'test'")
    return w, words, L.block_lists(w, words, names, n, most=most)


@_book.add("o_all_pairs", _sql("SELECT pair_id, count(*) AS n FROM words JOIN targets USING (pair_id) WHERE part = 'test' GROUP BY pair_id", Q.base(P3)))
def o_all_pairs(spark: SparkSession, sf: str) -> DataFrame:
    w = L.world(spark, sf)
    return S.spelled_pairs(w.words.where("part = 'test'"), w.targets).groupBy("pair_id").agg(F.count("*").alias("n"))


@_book.add("o_prune_union", _sql("SELECT DISTINCT pair_id, f, e FROM lists", Q.base(P1), Q.signatures("test"), Q.scores("test"), Q.lists(n=50)))
def o_prune_union(spark: SparkSession, sf: str) -> DataFrame:
    return _test(spark, sf, n=50)[2].select("pair_id", "f", "e").distinct()


def _topn(key: str, name: str) -> None:
    @_book.add(key, _sql("SELECT pair_id, f, e, score, rank FROM lists", Q.base(P1), Q.signatures("test"), Q.scores("test", (name,)), Q.lists((name,), 20)))
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return _test(spark, sf, names=(name,), n=20)[2].select("pair_id", "f", "e", "score", F.col("rank").cast("long").alias("rank"))


for _name in ("ency_topic", "edit", "freq", "crawl_time", "crawl_context", "ency_context"):
    _topn(f"o_topn_{_name}", _name)


@_book.add("o_near_edit", _sql("SELECT pair_id, f, e, score AS edit FROM s_edit WHERE score <= 0.5", Q.base(P3), Q.signatures("test"), Q.scores("test", ("edit",))))
def o_near_edit(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates within a normalised edit distance of a half, found by shared q-grams and not by the full product."""
    w = L.world(spark, sf)
    return S.near_spellings(w.words.where("part = 'test'"), w.targets, 0.5)


@_book.add("o_search_cost", _sql("SELECT signal, count(*) AS kept FROM lists GROUP BY signal UNION ALL SELECT 'union', count(*) FROM (SELECT DISTINCT pair_id, f, e FROM lists)", *_ALL))
def o_search_cost(spark: SparkSession, sf: str) -> DataFrame:
    lists = _test(spark, sf)[2]
    union = lists.select("pair_id", "f", "e").distinct().agg(F.count("*").alias("kept")).select(F.lit("union").alias("signal"), "kept")
    return lists.groupBy("signal").agg(F.count("*").alias("kept")).unionByName(union)


_RECALL = """p AS (SELECT pair_id, f, e, row_number() OVER (PARTITION BY pair_id, f ORDER BY score DESC, e) AS r FROM (SELECT pair_id, f, e, round(sum(1.0::DOUBLE / rank) / 6, 6) AS score FROM lists WHERE rank <= 50 GROUP BY ALL)),
x AS (SELECT pair_id, f, e FROM ranked WHERE position <= 10), y AS (SELECT pair_id, f, e FROM p WHERE r <= 10)"""


@_book.add("a_prune_recall", _sql("SELECT (SELECT count(*) FROM x) AS n, (SELECT count(*) FROM x JOIN y USING (pair_id, f, e)) AS found", *_ALL, Q.fusion(6), _RECALL))
def a_prune_recall(spark: SparkSession, sf: str) -> DataFrame:
    """The first ten of the fused ranking from lists of 1000, and how many of them lists of 50 still find."""
    ranked = L.block_fusion(_fused(spark, sf, P1, n=(1000, 50), most=10)[2])
    return ranked.groupBy("pair_id", "f", "e").agg(F.max("n").alias("n"), F.count("*").alias("k")).agg(F.count_if(F.col("n") == 1000).alias("n"), F.count_if((F.col("n") == 1000) & (F.col("k") == 2)).alias("found"))


# --- fusion, features, accuracy -----------------------------------------------------------------------------------

_ALL3 = (Q.base(P3), Q.signatures("test"), Q.scores("test"), Q.lists(), Q.fusion(6))


@_book.add("b_fusion", _sql("SELECT pair_id, f, e, score, position FROM ranked WHERE position <= 10", *_ALL3))
def b_fusion(spark: SparkSession, sf: str) -> DataFrame:
    return L.block_fusion(_fused(spark, sf, P3, most=10)[2]).select("pair_id", "f", "e", "score", "position")


_TWO = ("ency_topic", "ency_context")


@_book.add("b_fusion_subset", _sql("SELECT pair_id, f, e, score, position FROM ranked WHERE position <= 10", Q.base(P1), Q.signatures("test"), Q.scores("test", _TWO), Q.lists(_TWO), Q.fusion(2)))
def b_fusion_subset(spark: SparkSession, sf: str) -> DataFrame:
    return L.fusion(_test(spark, sf, names=_TWO)[2], 2).where("position <= 10").select("pair_id", "f", "e", "score", "position")


def _single(name: str) -> None:
    acc = "SELECT pair_id, count(*) AS n, round(avg(CASE WHEN best <= 1 THEN 1.0::DOUBLE ELSE 0 END), 6) AS top_1, round(avg(CASE WHEN best <= 10 THEN 1.0::DOUBLE ELSE 0 END), 6) AS top_10 FROM judged GROUP BY pair_id"

    @_book.add(f"b_single_{name}", _sql(acc, Q.base(P3), Q.signatures("test"), Q.scores("test", (name,)), Q.lists((name,)), Q.fusion(1), Q.accuracy()))
    def run(spark: SparkSession, sf: str) -> DataFrame:
        w, words, packed = _fused(spark, sf, P3, (name,), most=10)
        return L.topk_accuracy(L.block_fusion(packed), words, w.dictionary)


for _name in S.SIGNALS:
    _single(_name)

_ACC = "SELECT pair_id, count(*) AS n, round(avg(CASE WHEN best <= 1 THEN 1.0::DOUBLE ELSE 0 END), 6) AS top_1, round(avg(CASE WHEN best <= 10 THEN 1.0::DOUBLE ELSE 0 END), 6) AS top_10 FROM judged GROUP BY pair_id"


@_book.add("a_topk", _sql(_ACC, *_ALL3, Q.accuracy()))
def a_topk(spark: SparkSession, sf: str) -> DataFrame:
    w, words, packed = _fused(spark, sf, P3, most=10)
    return L.topk_accuracy(L.block_fusion(packed), words, w.dictionary)


@_book.add("a_gold_rank", _sql("SELECT pair_id, count(*) AS n, round(avg(coalesce(1.0::DOUBLE / best, 0)), 6) AS mrr, round(avg(CASE WHEN best IS NULL THEN 0.0::DOUBLE ELSE 1 END), 6) AS reachable FROM judged GROUP BY pair_id", *_ALL3, Q.accuracy()))
def a_gold_rank(spark: SparkSession, sf: str) -> DataFrame:
    w, words, packed = _fused(spark, sf, P3)
    return L.gold_rank_report(L.block_first_right(packed, words, w.dictionary), words, w.dictionary)


_FEATS = ", ".join(f"round({c}, 6) AS {c}" if c != "same_string" else c for c in L.FEATURES)


@_book.add("l_features", _sql(f"SELECT pair_id, f, e, {_FEATS}, label FROM feats WHERE rr_ency_topic > 0.02", *_ALL, Q.features()))
def l_features(spark: SparkSession, sf: str) -> DataFrame:
    w = L.world(spark, sf, P1)
    words = w.words.where("part = 'test'")
    out = L.block_features(L.block_lists(w, words, wide=True), w, words).where("rr_ency_topic > 0.02")
    return out.select("pair_id", "f", "e", *[F.round(c, 6).alias(c) if c != "same_string" else F.col(c) for c in L.FEATURES], "label")


@_book.add("w_corpus_sizes", _sql(f"SELECT 'natural' AS kind, lang AS name, CAST(sum(len({Q.words('text')})) AS BIGINT) AS n_tokens FROM documents WHERE text IS NOT NULL GROUP BY lang UNION ALL SELECT 'pseudo', pair_id, CAST(sum(len(ws)) AS BIGINT) FROM src GROUP BY pair_id", Q.base(P5)))
def w_corpus_sizes(spark: SparkSession, sf: str) -> DataFrame:
    natural = table(spark, sf, "documents", "lang", "text").where("text is not null").groupBy(F.col("lang").alias("name")).agg(F.sum(F.size(C.tokens(F.col("text")))).alias("n_tokens")).select(F.lit("natural").alias("kind"), "name", "n_tokens")
    source, _ = C.comparable(C.english_lines(spark, sf), P5)
    return natural.unionByName(source.groupBy(F.col("pair_id").alias("name")).agg(F.sum(F.size("ws")).alias("n_tokens")).select(F.lit("pseudo").alias("kind"), "name", "n_tokens"))
