"""Reversible line dedup: sharded cuckoo filters backed by an exact reference table.

A line's key is the line with ASCII white space stripped and A-Z lowered.  Keys of at least ``min_chars`` code points
held by at least ``min_docs`` documents are *common*: all their lines go, except in the largest doc_id that holds them.

* The reference table has one row per (key, document); counting it gives n_docs and keeper per key.  Documents are
  inserted and deleted as signed rows, so every decision can be taken back.
* Each shard of the key space has a cuckoo filter of its common keys: a key enters when its count reaches ``min_docs``
  and its fingerprint is deleted when the count falls below.  Lines probe the filter first; the few that it lets
  through are looked up in the exact table, so a false positive changes nothing.

Keys are 128-bit hashes.  Counting combines before the shuffle, so a line in a third of all documents is a row per task.
Filters and the exact table are broadcast only where their measured size is under ``broadcast_bytes``; beyond that the
references are sent to the shards' filters, and only document ids with their dropped keys travel to the documents.

Defined results: null or empty text is one empty line; rows with a null doc_id are left as they are and count nowhere;
repeated rows of a doc_id count as one document and are all returned; an empty table gives an empty one; other columns
pass through ``drop_lines``, but columns named n_lines and n_dropped are replaced.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.storage import Scratch, small_batches

SPACE = b" \t\n\x0b\x0c\r"
SHARDS, SALTS = 64, 16


class CuckooFilter:
    """Buckets of four 16-bit fingerprints; supports insert, delete and vectorised lookup of 64-bit keys."""

    def __init__(self, capacity: int, table: np.ndarray | None = None):
        buckets = 1 << max(1, int(np.ceil(np.log2(max(1, capacity) / 3.4))))
        self.table = np.zeros((buckets, 4), np.uint16) if table is None else table
        self.mask = np.uint64(len(self.table) - 1)

    @staticmethod
    def _mix(x: np.ndarray) -> np.ndarray:
        x = (x ^ x >> np.uint64(33)) * np.uint64(0xFF51AFD7ED558CCD)
        return x ^ x >> np.uint64(33)

    def _of(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        mixed = self._mix(np.atleast_1d(keys).astype(np.int64).view(np.uint64))
        mark = (mixed >> np.uint64(48)).astype(np.uint16)
        mark[mark == 0] = 1
        one = mixed & self.mask
        return mark, one, (one ^ self._mix(mark.astype(np.uint64))) & self.mask

    def contains(self, keys: np.ndarray) -> np.ndarray:
        mark, one, two = self._of(keys)
        return (self.table[one] == mark[:, None]).any(axis=1) | (self.table[two] == mark[:, None]).any(axis=1)

    def insert(self, key: int) -> bool:
        """False if the filter is too full; it then has to be rebuilt larger."""
        (mark,), (one,), (two,) = self._of(np.array([key]))
        for at in (one, two):
            if len(free := np.flatnonzero(self.table[at] == 0)):
                self.table[at, free[0]] = mark
                return True
        at = two
        for turn in range(500):
            slot = turn & 3
            mark, self.table[at, slot] = self.table[at, slot].copy(), mark
            at = (at ^ self._mix(np.array([mark], np.uint64))[0]) & self.mask
            if len(free := np.flatnonzero(self.table[at] == 0)):
                self.table[at, free[0]] = mark
                return True
        return False

    def delete(self, key: int) -> bool:
        """Remove one copy of the key's fingerprint; only for keys that were inserted."""
        (mark,), (one,), (two,) = self._of(np.array([key]))
        for at in (one, two):
            if len(held := np.flatnonzero(self.table[at] == mark)):
                self.table[at, held[0]] = 0
                return True
        return False

    @classmethod
    def of(cls, keys: np.ndarray) -> "CuckooFilter":
        capacity = len(keys)
        while True:
            made = cls(capacity)
            if all(made.insert(k) for k in keys.tolist()):
                return made
            capacity = max(8, 2 * capacity)

    def dump(self) -> bytes:
        return self.table.tobytes()

    @classmethod
    def load(cls, data: bytes) -> "CuckooFilter":
        return cls(0, np.frombuffer(data, np.uint16).reshape(-1, 4).copy())


def line_keys(text: str | None, min_chars: int) -> tuple[list[bytes], list[int], list[tuple[int, int]]]:
    """All lines of a text as UTF-8; the numbers of those whose keys are long enough; these keys' two hashes."""
    lines = (text or "").encode("utf-8", "surrogatepass").split(b"\n")
    at, keys = [], []
    for i, line in enumerate(lines):
        key = line.strip(SPACE).lower()
        if len(key) >= min_chars and (len(key) >= 4 * min_chars or len(key.decode("utf-8", "surrogatepass")) >= min_chars):
            h = xxhash.xxh3_128_intdigest(key)
            at.append(i)
            keys.append((h >> 64, h & 0xFFFFFFFFFFFFFFFF))
    return lines, at, keys


def _signed(x: list[int]) -> np.ndarray:
    return np.array(x, np.uint64).view(np.int64)


def references(docs: DataFrame, min_chars: int = 40) -> DataFrame:
    """One row (h1, h2, doc_id) per distinct key of each row of (doc_id, text)."""

    def read(batches):
        for batch in batches:
            one, two, of = [], [], []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                for a, b in set(line_keys(text.as_py(), min_chars)[2]):
                    one.append(a)
                    two.append(b)
                    of.append(doc)
            yield pa.RecordBatch.from_arrays([pa.array(_signed(one)), pa.array(_signed(two)), pa.array(of, pa.int64())], ["h1", "h2", "doc_id"])

    small_batches(docs.sparkSession)
    found = docs.where(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return found.mapInArrow(read, "h1 long, h2 long, doc_id long")


def reference_counts(refs: DataFrame) -> DataFrame:
    """n_docs and keeper of each key."""
    return refs.groupBy("h1", "h2").agg(F.count_distinct("doc_id").alias("n_docs"), F.max("doc_id").alias("keeper"))


def build_filters(common: DataFrame, shards: int = SHARDS) -> DataFrame:
    """(shard, n_keys, filter) of a table of distinct common keys."""

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        made = CuckooFilter.of(pdf["h1"].to_numpy())
        return pd.DataFrame({"shard": [pdf["shard"].iloc[0]], "n_keys": [len(pdf)], "filter": [made.dump()]})

    return common.select(F.pmod("h2", F.lit(shards)).cast("int").alias("shard"), "h1").groupBy("shard").applyInPandas(build, "shard int, n_keys long, filter binary")


def update_filters(filters: DataFrame, entered: DataFrame, left: DataFrame, counts: DataFrame, min_docs: int, shards: int = SHARDS) -> DataFrame:
    """Filters after keys (h1, h2) became common or ceased to be; a shard that overflows is rebuilt from ``counts``."""
    signed = entered.select("h1", "h2", F.lit(1).alias("sign")).unionByName(left.select("h1", "h2", F.lit(-1).alias("sign")))
    now = counts.where(F.col("n_docs") >= min_docs).select("h1", "h2", F.lit(0).alias("sign"))
    both = signed.unionByName(now).withColumn("shard", F.pmod("h2", F.lit(shards)).cast("int"))

    def update(old: pd.DataFrame, keys: pd.DataFrame) -> pd.DataFrame:
        sign, h1 = keys["sign"].to_numpy(), keys["h1"].to_numpy()
        shard = int((keys if len(keys) else old)["shard"].iloc[0])
        kept = h1[sign == 0]
        made, fits = (CuckooFilter.load(old["filter"].iloc[0]), True) if len(old) else (CuckooFilter(len(kept)), True)
        for key in h1[sign < 0].tolist():
            made.delete(key)
        fits = all(made.insert(key) for key in h1[sign > 0].tolist())
        made = made if fits else CuckooFilter.of(kept)
        return pd.DataFrame({"shard": [shard], "n_keys": [len(kept)], "filter": [made.dump()]})

    return filters.groupBy("shard").cogroup(both.groupBy("shard")).applyInPandas(update, "shard int, n_keys long, filter binary")


class LineIndex:
    """The reference table, its counts and its filters, as tables in the shared folder.

    References are appended, a segment a commit; deleted documents are listed with the commit that deleted them, and
    hide their rows in earlier segments.  Counts are the old counts plus those of the rows that a commit adds or hides;
    only keys that lose their keeper are counted anew.  Filters get the keys that became common or ceased to be.
    """

    def __init__(self, spark: SparkSession, min_chars: int = 40, min_docs: int = 5, shards: int = SHARDS):
        self.spark, self.min_chars, self.min_docs, self.shards = spark, min_chars, min_docs, shards
        self.scratch, self.version = Scratch(spark, "lines"), 0
        self.segments: list[tuple[int, DataFrame]] = []
        self.hidden: list[tuple[int, DataFrame]] = []
        self.counts = self.filters = None

    def refs(self) -> DataFrame:
        """(h1, h2, doc_id) of all documents that are in the index."""
        out = None
        for v, segment in self.segments:
            for w, gone in self.hidden:
                if w > v:
                    segment = segment.join(gone, "doc_id", "left_anti")
            rows = segment.select("h1", "h2", "doc_id")
            out = rows if out is None else out.unionByName(rows)
        return out if out is not None else self.spark.createDataFrame([], "h1 long, h2 long, doc_id long")

    def insert(self, docs: DataFrame) -> "LineIndex":
        """Add documents; the lines of a doc_id that is known already are added to those it has."""
        v, found = self.version + 1, references(docs, self.min_chars)
        if self.segments:
            found = found.distinct().join(self.refs(), ["h1", "h2", "doc_id"], "left_anti")
        segment = self.scratch.table(found, f"refs{v}")
        fresh = reference_counts(segment)
        if self.counts is not None:
            fresh = self.counts.unionByName(fresh).groupBy("h1", "h2").agg(F.sum("n_docs").alias("n_docs"), F.max("keeper").alias("keeper"))
        self.segments.append((v, segment))
        return self._commit(fresh)

    def delete(self, docs: DataFrame) -> "LineIndex":
        """Forget documents by doc_id; ``docs`` needs no text."""
        v, gone = self.version + 1, docs.select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id is not null").distinct()
        gone = self.scratch.table(gone, f"gone{v}")
        lost = self.scratch.table(reference_counts(self.refs().join(gone, "doc_id", "left_semi")).select("h1", "h2", F.col("n_docs").alias("less"), F.col("keeper").alias("left")), f"lost{v}")
        self.hidden.append((v, gone))
        if self.counts is None:
            self.counts = reference_counts(self.refs())
        after = self.counts.join(lost, ["h1", "h2"], "left").withColumn("n_docs", F.col("n_docs") - F.coalesce("less", F.lit(0))).where("n_docs > 0")
        after = self.scratch.table(after, f"after{v}")
        orphans = after.where("left = keeper").select("h1", "h2")
        anew = self.refs().join(orphans, ["h1", "h2"], "left_semi").groupBy("h1", "h2").agg(F.max("doc_id").alias("next"))
        fresh = after.join(anew, ["h1", "h2"], "left").select("h1", "h2", "n_docs", F.coalesce("next", "keeper").alias("keeper"))
        return self._commit(fresh)

    def _commit(self, counts: DataFrame) -> "LineIndex":
        v, before, held = self.version + 1, self.counts, self.filters
        self.counts = self.scratch.table(counts, f"counts{v}")
        if held is None:
            self.filters = self.scratch.table(build_filters(self.common(), self.shards), f"filters{v}")
        else:
            was, common = before.where(F.col("n_docs") >= self.min_docs), self.common()
            entered, left = common.join(was, ["h1", "h2"], "left_anti"), was.join(common, ["h1", "h2"], "left_anti")
            self.filters = self.scratch.table(update_filters(held, entered, left, self.counts, self.min_docs, self.shards), f"filters{v}")
            self.scratch.drop(f"counts{self.version}", f"filters{self.version}", f"lost{v}", f"after{v}")
        self.version = v
        return self

    def common(self) -> DataFrame:
        return self.counts.where(F.col("n_docs") >= self.min_docs).select("h1", "h2", "keeper")

    def drop_lines(self, docs: DataFrame, broadcast_bytes: int = 32 << 20) -> DataFrame:
        """``docs`` with text replaced, and n_lines and n_dropped added.

        Lines probe the shards' filters, and what passes is looked up in the exact table.  Filters and common keys are
        broadcast while they are measured to fit; beyond that the references travel to their shard's filter instead,
        and those that pass are joined with the exact table.
        """
        n = self.common().count()
        if 24 * n <= broadcast_bytes:
            return self._drop_by_table(docs)
        return self._drop_by_join(docs)

    def _drop_by_table(self, docs: DataFrame) -> DataFrame:
        rows = self.common().toPandas().to_numpy(np.int64)  # size checked by the caller
        rows = rows[np.lexsort((rows[:, 1], rows[:, 0]))]
        filters = {r["shard"]: bytes(r["filter"]) for r in self.filters.collect()}
        shared, shards = docs.sparkSession.sparkContext.broadcast((rows, filters)), self.shards
        opened: dict = {}

        def dropped(doc: int, keys: list[tuple[int, int]], _) -> list[bool]:
            rows, filters = shared.value
            one, two = _signed([k[0] for k in keys]), _signed([k[1] for k in keys])
            out = [False] * len(keys)
            for shard in np.unique(two % shards).tolist():
                if shard in filters:
                    own = np.flatnonzero(two % shards == shard)
                    if shard not in opened:
                        opened[shard] = CuckooFilter.load(filters[shard])
                    for i in own[opened[shard].contains(one[own])].tolist():
                        k = int(np.searchsorted(rows[:, 0], one[i]))
                        while k < len(rows) and rows[k, 0] == one[i]:
                            out[i] |= bool(rows[k, 1] == two[i] and rows[k, 2] != doc)
                            k += 1
            return out

        return _rewrite(docs, None, dropped, self.min_chars)

    def passed(self, salts: int = SALTS) -> DataFrame:
        """(h1, h2, doc_id, salt) of the references that their shard's filter lets through.

        A shard's filter and references come to a task sorted, the filter first, so a task holds one filter and a batch.
        Filters are sent ``salts`` times and references go to one copy by their document, so that a line in a third of
        all documents is probed by many tasks.
        """
        shard, salt = F.pmod("h2", F.lit(self.shards)).cast("int").alias("shard"), F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int").alias("salt")
        none = F.lit(None)
        sent = self.filters.select("shard", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), F.lit(0).alias("kind"), none.cast("long").alias("h1"), none.cast("long").alias("h2"), none.cast("long").alias("doc_id"), "filter")
        asked = self.refs().select(shard, salt, F.lit(1).alias("kind"), "h1", "h2", "doc_id", none.cast("binary").alias("filter"))
        dealt = sent.unionByName(asked).repartition("shard", "salt").sortWithinPartitions("shard", "salt", "kind")

        def probe(batches):
            now, opened = None, None
            for batch in batches:
                shard, salt, kind = (batch.column(k).to_numpy() for k in range(3))
                key = shard.astype(np.int64) * salts + salt
                cut = np.flatnonzero(np.diff(key)) + 1
                for a, b in zip([0, *cut.tolist()], [*cut.tolist(), len(key)], strict=True):
                    if a == b:
                        continue
                    if now != key[a]:
                        now, opened = key[a], None
                    if kind[a] == 0:
                        opened = CuckooFilter.load(batch.column(6)[a].as_py())
                        a += 1
                    if opened is not None and a < b:
                        part = batch.slice(a, b - a)
                        yield part.filter(pa.array(opened.contains(part.column(3).to_numpy()))).select(["h1", "h2", "doc_id", "salt"])

        return dealt.mapInArrow(probe, "h1 long, h2 long, doc_id long, salt int")

    def _drop_by_join(self, docs: DataFrame) -> DataFrame:
        exact = self.common().withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        hits = self.passed().join(exact, ["h1", "h2", "salt"]).where("doc_id <> keeper").groupBy("doc_id").agg(F.collect_set(F.struct("h1", "h2")).alias("_gone"))
        hits = hits.withColumnRenamed("doc_id", "_hit")

        def dropped(doc: int, keys: list[tuple[int, int]], gone) -> list[bool]:
            held = {(x["h1"], x["h2"]) for x in gone or ()}
            return [k in held for k in zip(_signed([k[0] for k in keys]).tolist(), _signed([k[1] for k in keys]).tolist(), strict=True)] if held else [False] * len(keys)

        return _rewrite(docs, hits, dropped, self.min_chars)


def _rewrite(docs: DataFrame, hits: DataFrame | None, dropped, min_chars: int) -> DataFrame:
    small_batches(docs.sparkSession)
    own = [c for c in docs.columns if c not in ("n_lines", "n_dropped")]
    docs = docs.select(*own)
    found = docs.select(F.struct(*[c for c in own if c != "text"]).alias("_row"), F.col("doc_id").cast("long").alias("_doc"), F.col("text").cast("string").alias("_text"))
    joined = hits is not None
    if joined:
        found = found.join(hits, F.col("_doc") == F.col("_hit"), "left").drop("_hit")
    kinds = dict(docs.dtypes) | {"text": "string"}
    schema = ", ".join(f"`{n}` {kinds[n]}" for n in own) + ", n_lines long, n_dropped long"
    text_at = own.index("text")

    def rewrite(batches):
        for batch in batches:
            gone = batch.column(3).to_pylist() if joined else [None] * len(batch)
            texts, n_lines, n_gone = [], [], []
            for doc, text, own_gone in zip(batch.column(1).to_pylist(), batch.column(2), gone, strict=True):
                text = text.as_py()
                lines, at, keys = line_keys(text, min_chars)
                out = {i for i, x in zip(at, dropped(doc, keys, own_gone), strict=True) if x} if keys and doc is not None else set()
                n_lines.append(len(lines))
                n_gone.append(len(out))
                texts.append(text if not out else b"\n".join(x for i, x in enumerate(lines) if i not in out).decode("utf-8", "surrogatepass"))
            cols = batch.column(0).flatten()
            cols.insert(text_at, pa.array(texts, pa.string()))
            yield pa.RecordBatch.from_arrays([*cols, pa.array(n_lines, pa.int64()), pa.array(n_gone, pa.int64())], [*own, "n_lines", "n_dropped"])

    return found.mapInArrow(rewrite, schema)


def dedup_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, broadcast_bytes: int = 32 << 20) -> DataFrame:
    """Insert all documents into a fresh index and drop their common lines."""
    return LineIndex(docs.sparkSession, min_chars, min_docs).insert(docs).drop_lines(docs, broadcast_bytes)
