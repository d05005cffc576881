"""Benchmark decontamination with a distributed positional inverted index, in DataFrame operations only.

Words are runs of ASCII digits, ASCII letters (A-Z lowered) and non-ASCII characters.  A window is ``width`` consecutive
words of a benchmark item; a shorter item is one window.  A document word inside any occurrence of a window is hit.

1. Documents are cut into words once and stored (``_row``, doc_id, n_words, words joined by a space).
2. The corpus frequency of every benchmark word is counted over all documents.
3. Each window gives its two rarest words with their offsets; the postings (term, row, position) of these words are
   stored.  Windows with a word that no document has are dropped.
4. The two lists of a window are intersected with their offsets taken off: what is left is an alignment (row, item,
   shift).  Windows of an item that share an alignment share its row, so a passage of many windows is one candidate.
5. An alignment is compared with the document's words; exact windows become hits.

Benchmark tables are broadcast only while their measured size is under ``small_bytes`` and are joined by shuffle beyond
that; items travel as numbers, not as their words.

Defined results: null text has no words; a null or wordless item has no window; rows with equal or null doc_id are
separate documents and are all returned; item_ids are compared as text; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexbridge.storage import Scratch

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    """The array of words of a text; ``lower`` is used only where it can touch nothing but A-Z."""
    ascii_only = F.octet_length(text) == F.length(text)
    lowered = F.when(ascii_only, F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))
    return F.regexp_extract_all(F.coalesce(lowered, F.lit("")), F.lit(WORD), F.lit(0))


def _few(df: DataFrame, small_bytes: int) -> DataFrame:
    """``df``, marked for broadcast if the measured size of its rows allows it; ``df`` is read twice."""
    width = F.lit(24)
    for name, kind in df.dtypes:
        width = width + (F.coalesce(F.octet_length(name), F.lit(0)) + 8 if kind == "string" else F.coalesce(F.octet_length(F.array_join(name, " ")) + 8 * F.size(name), F.lit(0)) if kind == "array<string>" else F.lit(8))
    size = df.agg(F.coalesce(F.sum(width.cast("long")), F.lit(0))).first()[0]
    return F.broadcast(df) if size <= small_bytes else df


class PositionalIndex:
    """Word-cut documents and stored postings in the shared folder."""

    def __init__(self, docs: DataFrame, small_bytes: int = 16 << 20, carry: str | None = None):
        self.scratch, self.small_bytes = Scratch(docs.sparkSession, "postings"), small_bytes
        carried = F.col(carry).alias("carried") if carry else F.lit(None).cast("string").alias("carried")
        cut = docs.select(F.col("doc_id").alias("doc_id"), carried, words(F.col("text").cast("string")).alias("w"))
        cut = cut.select(F.monotonically_increasing_id().alias("_row"), "doc_id", "carried", F.size("w").alias("n_words"), F.array_join("w", " ").alias("line"))
        self.docs = self.scratch.table(cut, "docs")
        self.made = 0

    def tokens(self) -> DataFrame:
        """(row, pos, term) of every word."""
        return self.docs.where("n_words > 0").select("_row", F.posexplode(F.split("line", " ")).alias("pos", "term"))

    def frequencies(self, terms: DataFrame) -> DataFrame:
        """(term, n) for those of ``terms`` that occur; ``terms`` must be distinct."""
        some = _few(terms, self.small_bytes)
        return self.tokens().select("term").join(some, "term").groupBy("term").agg(F.count("*").alias("n"))

    def postings(self, terms: DataFrame | None = None) -> DataFrame:
        """Stored (term, row, pos) of all words or of distinct ``terms``."""
        rows = self.tokens()
        if terms is not None:
            rows = rows.join(_few(terms, self.small_bytes), "term")
        self.made += 1
        return self.scratch.table(rows.select("term", "_row", "pos"), f"postings{self.made}")

    def phrases(self, items: DataFrame, width: int = 10) -> DataFrame:
        """Exact matches: (row, item, shift, starts, k); ``starts`` are the word positions of matching windows."""
        cut = items.select(F.col("item_id").cast("string").alias("item"), words(F.col("text").cast("string")).alias("w")).where("item is not null and size(w) > 0").distinct()
        cut = self.scratch.table(cut.select(F.monotonically_increasing_id().alias("no"), "item", "w"), f"items{self.made}")
        windows = cut.select("no", "w", F.least(F.size("w"), F.lit(width)).alias("k")).select("no", "w", "k", F.explode(F.sequence(F.lit(0), F.size("w") - F.col("k"))).alias("at"))
        slots = windows.select("no", "at", F.posexplode(F.slice("w", F.col("at") + 1, F.col("k"))).alias("off", "term"))
        slots = self.scratch.table(slots.groupBy("no", "at", "term").agg(F.min("off").alias("off")), f"slots{self.made}")
        terms = self.scratch.table(slots.select("term").distinct(), f"terms{self.made}")
        counts = self.scratch.table(self.frequencies(terms), f"frequencies{self.made}")
        by_window = Window.partitionBy("no", "at")
        ranked = slots.join(counts, "term", "left").withColumn("least", F.min(F.coalesce("n", F.lit(0))).over(by_window)).where("least > 0")
        ranked = ranked.withColumn("r", F.row_number().over(by_window.orderBy("n", "term"))).where("r <= 2")
        place = F.struct("term", (F.col("at") + F.col("off")).alias("at"))
        pairs = ranked.groupBy("no", "at").agg(F.max(F.when(F.col("r") == 1, place)).alias("one"), F.max(F.when(F.col("r") == 2, place)).alias("two"))
        pairs = pairs.select("no", F.col("one.term").alias("term"), F.col("one.at").alias("at"), F.col("two.term").alias("term2"), F.col("two.at").alias("at2")).distinct()
        pairs = self.scratch.table(pairs, f"pairs{self.made}")
        rare = pairs.select("term").unionByName(pairs.select(F.col("term2").alias("term"))).where("term is not null").distinct()
        posted = self.postings(rare)
        first = posted.join(_few(pairs, self.small_bytes), "term").select("_row", "no", (F.col("pos") - F.col("at")).alias("shift"), "term2", (F.col("pos") - F.col("at") + F.col("at2")).alias("pos2"))
        second = posted.select(F.col("_row"), F.col("term").alias("term2"), F.col("pos").alias("pos2"))
        both = first.where("term2 is not null").join(second, ["_row", "term2", "pos2"]).select("_row", "no", "shift")
        found = both.unionByName(first.where("term2 is null").select("_row", "no", "shift")).distinct()
        found = self.scratch.table(found, f"aligned{self.made}")
        lined = self.docs.select("_row", F.split("line", " ").alias("dw")).join(_few(found, self.small_bytes), "_row").join(_few(cut, self.small_bytes), "no")
        k = F.least(F.size("w"), F.lit(width))
        starts = F.filter(
            F.sequence(F.lit(0), F.size("w") - k),
            lambda s: (F.col("shift") + s >= 0) & (F.slice("dw", F.greatest(F.col("shift") + s + 1, F.lit(1)), k) == F.slice("w", s + 1, k)),
        )
        return lined.select("_row", "item", "shift", F.transform(starts, lambda s: s + F.col("shift")).alias("starts"), k.alias("k")).where("size(starts) > 0")

    def proximity(self, items: DataFrame, span: int = 20) -> DataFrame:
        """(row, doc_id, item, pos): occurrences of an item's rarest word with all its other words within ``span`` words.

        Positions are bucketed by ``span``, so that the range becomes an equi-join on three neighbouring buckets.
        """
        slots = items.select(F.col("item_id").cast("string").alias("item"), F.explode(F.array_distinct(words(F.col("text").cast("string")))).alias("term"))
        counts = self.frequencies(slots.select("term").distinct())
        ranked = slots.join(counts, "term", "left").withColumn("r", F.row_number().over(Window.partitionBy("item").orderBy(F.coalesce("n", F.lit(0)), "term"))).withColumn("others", F.count("*").over(Window.partitionBy("item")) - 1)
        posted = self.postings(slots.select("term").distinct())
        anchors = posted.join(ranked.where("r = 1").select("term", "item", "others"), "term").select("_row", "item", "others", "pos", F.explode(F.array(*[F.floor(F.col("pos") / span) + d for d in (-1, 0, 1)])).alias("b"))
        rest = posted.join(ranked.where("r > 1").select("term", "item"), "term").select("_row", "item", "term", F.col("pos").alias("p"), F.floor(F.col("pos") / span).alias("b"))
        near = anchors.join(rest, ["_row", "item", "b"], "left").where(f"p is null or abs(p - pos) <= {int(span)}")
        held = near.groupBy("_row", "item", "pos", "others").agg(F.count_distinct("term").alias("n")).where("n = others")
        return held.join(self.docs.select("_row", "doc_id"), "_row").select("_row", "doc_id", "item", "pos")


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = 10, carry: str | None = None) -> DataFrame:
    """(doc_id, n_words, n_hit, items, contaminated) of every row of ``docs``, and ``carried``, its column ``carry``."""
    index = PositionalIndex(docs, carry=carry)
    spans = index.phrases(benchmark, width).select("_row", "item", F.transform("starts", lambda s: F.struct(s.alias("s"), F.col("k").alias("k"))).alias("spans"))
    hits = spans.groupBy("_row").agg(F.flatten(F.collect_list("spans")).alias("spans"), F.array_sort(F.collect_set("item")).alias("items"))
    covered = F.array_distinct(F.flatten(F.transform("spans", lambda x: F.sequence(x["s"], x["s"] + x["k"] - 1))))
    hits = index.scratch.table(hits.select("_row", "items", F.size(covered).cast("long").alias("n_hit")), "hits")
    joined = index.docs.select("_row", "doc_id", "carried", F.col("n_words").cast("long").alias("n_words")).join(hits, "_row", "left")
    none = F.array().cast("array<string>")
    return joined.select("doc_id", "n_words", F.coalesce("n_hit", F.lit(0).cast("long")).alias("n_hit"), F.coalesce("items", none).alias("items"), F.col("n_hit").isNotNull().alias("contaminated"), "carried")
