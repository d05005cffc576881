"""Language pairs over the given tables.

No dictionary or bitext is given, so pseudo-languages stand in: the source side is English under a known letter
substitution, drawn from other lines than the English side, and the true dictionary is known.  Every table carries
``pair_id``; all pairs run in one plan.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.functions.text import COGNATE, CYRILLIC, FAR, LATIN, hash_digit, hash_number, tokens
from lexbridge.sources.tables import table


@dataclass(frozen=True)
class PseudoPair:
    letters: tuple[str, str]
    script: bool = False  # names go letter by letter into Cyrillic, other words through ``letters`` first
    ambiguous: bool = False  # one word in eight has a second form, used on even lines
    small: bool = False  # a quarter of the lines


PAIRS = {
    "px_cognate": PseudoPair(COGNATE),
    "px_far": PseudoPair(FAR),
    "px_script": PseudoPair(FAR, script=True),
    "px_ambig": PseudoPair(COGNATE, ambiguous=True),
    "px_small": PseudoPair(FAR, small=True),
}
DEFAULT = ("px_cognate", "px_far", "px_script")


def is_name(word: Column) -> Column:
    return hash_number(word) % 4 == 0


def foreign(word: Column, line_no: Column, pair: PseudoPair) -> Column:
    """The pseudo-language's form of an English word."""
    out = F.translate(word, *pair.letters)
    if pair.script:
        out = F.translate(F.when(is_name(word), word).otherwise(out), LATIN, CYRILLIC)
    if pair.ambiguous:
        out = F.when((hash_number(word) % 8 == 0) & (line_no % 2 == 0), F.concat(out, F.lit("x"))).otherwise(out)
    return out


def _forms(words: str, line_no: Column, pair: PseudoPair) -> Column:
    return F.transform(words, lambda w: foreign(w, line_no, pair))


def distinct_documents(docs: DataFrame) -> DataFrame:
    """The smallest doc_id of each text; only ids and hashes are shuffled."""
    first = docs.where("text is not null").groupBy(F.md5("text").alias("_h")).agg(F.min("doc_id").alias("doc_id")).select("doc_id")
    return docs.join(first, "doc_id", "left_semi")


def english_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, corpus, line_no, ws): lines of distinct English documents; odd sources are the encyclopedia."""
    docs = distinct_documents(table(spark, sf_dir, "documents", "doc_id", "text", "lang", "source").where("lang = 'en'"))
    corpus = F.when(F.substring("source", 4, 9).cast("int") % 2 == 1, "ency").otherwise("crawl")
    lines = docs.select("doc_id", corpus.alias("corpus"), F.posexplode(F.split("text", "\n")).alias("line_no", "line"))
    return lines.select("doc_id", "corpus", "line_no", tokens(F.col("line")).alias("ws")).where("size(ws) > 0")


def comparable(lines: DataFrame, pairs: tuple[str, ...] = DEFAULT, rho: str = "6") -> tuple[DataFrame, DataFrame]:
    """Source and English sides (pair_id, doc_id, corpus, line_no, ws) of comparable corpora."""
    kept = lambda side: hash_digit(side, F.col("doc_id"), "-", F.col("line_no")) < rho
    forms = []
    for name in pairs:
        spec = PAIRS[name]
        keep = hash_digit("q", F.col("doc_id"), "-", F.col("line_no")) < "4" if spec.small else F.lit(True)
        forms.append(F.when(keep, F.struct(F.lit(name).alias("pair_id"), _forms("ws", F.col("line_no"), spec).alias("ws"))))
    source = lines.where(kept("s")).select("doc_id", "corpus", "line_no", F.explode(F.array(*forms)).alias("x")).where("x is not null").select("x.pair_id", "doc_id", "corpus", "line_no", "x.ws")
    english = lines.where(kept("t")).select(F.explode(F.array(*map(F.lit, pairs))).alias("pair_id"), "doc_id", "corpus", "line_no", "ws")
    return source, english


def true_dictionary(english: DataFrame, pairs: tuple[str, ...] = DEFAULT) -> DataFrame:
    """(pair_id, f, e) for every word of the English side; ambiguous words have two rows."""
    return dictionary_of(english.select("pair_id", F.explode("ws").alias("e")).distinct(), pairs)


def dictionary_of(words: DataFrame, pairs: tuple[str, ...] = DEFAULT) -> DataFrame:
    """``true_dictionary`` of distinct English words (pair_id, e)."""
    out = None
    for name in pairs:
        spec = PAIRS[name]
        forms = F.array_distinct(F.array(foreign(F.col("e"), F.lit(1), spec), foreign(F.col("e"), F.lit(0), spec)))
        rows = words.where(F.col("pair_id") == name).select("pair_id", F.explode(forms).alias("f"), "e")
        out = rows if out is None else out.unionByName(rows)
    return out


def dated(docs: DataFrame, events: DataFrame) -> DataFrame:
    """(doc_id, day): the day of the event that a document's id maps to."""
    n = events.count()
    return docs.withColumn("_e", (F.col("doc_id") * 7919) % n).join(events.select(F.col("event_id").alias("_e"), F.to_date("ts").alias("day")), "_e").select("doc_id", "day")


def bitext(spark: SparkSession, sf_dir: str, pairs: tuple[str, ...] = DEFAULT) -> DataFrame:
    """Aligned sentences (pair_id, sent_id, digit, part, f, e) of 1 to 40 words.

    The source side lacks the word ``a``, and on sentences with an even hash neighbouring words are swapped.
    """
    docs = distinct_documents(table(spark, sf_dir, "documents", "doc_id", "text", "lang").where("lang = 'en'"))
    sents = docs.select("doc_id", F.posexplode(F.split("text", r"[.!?\n]")).alias("no", "sent")).select("doc_id", "no", tokens(F.col("sent")).alias("e")).where("size(e) between 1 and 40")
    digit = hash_digit("split", F.col("doc_id"))
    part = F.when(digit <= "2", "train").when(digit == "e", "dev").when(digit == "f", "devtest")
    sent_id = F.concat(F.col("doc_id").cast("string"), F.lit("-"), F.col("no").cast("string"))
    base = sents.select(sent_id.alias("sent_id"), digit.alias("digit"), part.alias("part"), "e", F.filter("e", lambda w: w != "a").alias("k")).where("size(k) > 0")
    n = F.size("k")
    swapped = F.transform("k", lambda w, i: F.get("k", F.when((i % 2 == 0) & (i + 1 < n), i + 1).when(i % 2 == 1, i - 1).otherwise(i)))
    base = base.withColumn("k", F.when(hash_number(F.col("sent_id")) % 2 == 0, swapped).otherwise(F.col("k")))
    forms = [F.struct(F.lit(p).alias("pair_id"), _forms("k", F.lit(1), PAIRS[p]).alias("f")) for p in pairs]
    return base.select("sent_id", "digit", "part", "e", F.explode(F.array(*forms)).alias("x")).select("x.pair_id", "sent_id", "digit", "part", "x.f", "e")
