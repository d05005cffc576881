"""Delta-maintained token totals by source, language and tokenizer version.

The ledger keeps, per batch, what it did to documents and what that adds to the totals:

* ``documents``: the new state (source, lang, counts, alive) of every (doc_id, tokenizer) that the batch changed; the
  state of a document is its row in the last batch that has one.
* ``deltas``: one signed row per (source, lang, tokenizer): new counts in, old counts out.  Totals are their sum.

So an insert of a known document is a revision, a second delete adds nothing, and a document that moves to another
source leaves the old one.  A batch is a folder that counts from the moment its mark is written; what a lost driver left
without a mark is overwritten by the next try.  Batches are known by the folders and the lists of folded batches, not by
the object: a batch id is applied once, also by another ledger on the same path and after ``compact``.

Defined results: null source or lang is a group of its own; null counts are 0; within a batch, a document's repeated
rows of a tokenizer count once, as their largest (n_tokens, n_chars); a delete in the same batch as an upsert of the
document comes first; rows with a null doc_id cannot be found again and are added as they come; an empty batch adds
nothing and is known; groups whose documents and tokens all cancel out stay with zeros, so that a consumer sees them go.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.storage import drop_path, small_batches

GROUP = ["source", "lang", "tokenizer"]
SUMS = ["n_docs", "n_tokens", "n_chars"]
KEY = ["doc_id", "tokenizer"]
_STATE = "doc_id long, tokenizer string, source string, lang string, n_tokens long, n_chars long, alive boolean"
_DELTA = "source string, lang string, tokenizer string, n_docs long, n_tokens long, n_chars long"


def counted(docs: DataFrame, tokenizers: dict[str, str]) -> DataFrame:
    """(doc_id, source, lang, n_chars, tokens) of (doc_id, text, source, lang): ``tokens`` has the number of ids by each
    of ``tokenizers``, name to file, in their order.  Texts are read once."""
    import pyarrow as pa

    from lexbridge.llm.tokens import encoder, release, slices

    files = list(tokenizers.values())

    def count(batches):
        for batch in batches:
            lens = [[n for part in slices(batch.column(4)) for n in encoder(f).encode(part)[1].tolist()] for f in files]
            flat = pa.array([n for row in zip(*lens, strict=True) for n in row], pa.int64())
            lists = pa.ListArray.from_arrays(pa.array(range(0, len(flat) + 1, len(files)), pa.int32()), flat)
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], lists], ["doc_id", "source", "lang", "n_chars", "tokens"])
        release()

    small_batches(docs.sparkSession)
    text = F.col("text").cast("string")
    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"), F.coalesce(F.length(text), F.lit(0)).cast("long").alias("n_chars"), text.alias("text"))
    return some.mapInArrow(count, "doc_id long, source string, lang string, n_chars long, tokens array<long>")


def by_tokenizer(rows: DataFrame, names: list[str]) -> DataFrame:
    """A row per document and tokenizer of ``counted`` documents, as ``commit`` takes them."""
    one = F.explode(F.arrays_zip(F.lit(list(names)).alias("tokenizer"), F.col("tokens").alias("n")))
    return rows.select("doc_id", "source", "lang", "n_chars", one.alias("_t")).select("doc_id", "source", "lang", "n_chars", F.col("_t.tokenizer").alias("tokenizer"), F.col("_t.n").alias("n_tokens"))


class TokenLedger:
    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    # --- what is there ---

    def _fs(self):
        jvm = self.spark.sparkContext._jvm
        root = jvm.org.apache.hadoop.fs.Path(self.path)
        return root, root.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), jvm

    def _read(self, name: str) -> str:
        _, fs, jvm = self._fs()
        stream = fs.open(jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}"))
        try:
            return bytes(stream.readAllBytes()).decode()
        finally:
            stream.close()

    def _mark(self, folder: str, said: dict) -> None:
        """The mark is written under another name first: a rename is one step, half a mark cannot be seen."""
        _, fs, jvm = self._fs()
        new, mark = (jvm.org.apache.hadoop.fs.Path(f"{self.path}/{folder}/{n}") for n in ("_mark.new", "_mark"))
        stream = fs.create(new, True)
        stream.write(bytearray(json.dumps(said).encode()))
        stream.close()
        fs.rename(new, mark)

    def _segments(self) -> list[dict]:
        """Marks of all live segments in the order of their commits.  A compacted one replaces those it names."""
        root, fs, jvm = self._fs()
        if not fs.exists(root):
            return []
        folders = [str(s.getPath().getName()) for s in fs.listStatus(root)]
        marks = [json.loads(self._read(f"{f}/_mark")) | {"folder": f} for f in folders if fs.exists(jvm.org.apache.hadoop.fs.Path(f"{self.path}/{f}/_mark"))]
        replaced = {f for m in marks for f in m["replaces"]}
        return sorted((m for m in marks if m["folder"] not in replaced), key=lambda m: m["order"])

    def batches(self) -> list[str]:
        """Ids of all batches applied so far."""
        return [b for m in self._segments() for b in m["batches"]]

    def _table(self, kind: str, schema: str, marks: list[dict]) -> DataFrame:
        out = None
        for m in marks:
            part = self.spark.read.schema(schema).parquet(f"{self.path}/{m['folder']}/{kind}").withColumn("_order", F.lit(m["order"]))
            out = part if out is None else out.unionByName(part)
        return out if out is not None else self.spark.createDataFrame([], schema).withColumn("_order", F.lit(0))

    def documents(self) -> DataFrame:
        """The state of every document that is alive."""
        return _latest(self._table("documents", _STATE, self._segments())).where("alive").drop("alive")

    def totals(self) -> DataFrame:
        """(source, lang, tokenizer, n_docs, n_tokens, n_chars): the sum of all deltas."""
        return self._table("deltas", _DELTA, self._segments()).groupBy(*GROUP).agg(*[F.sum(c).alias(c) for c in SUMS])

    # --- what changes it ---

    def commit(self, batch: str, upserts: DataFrame | None = None, deletes: DataFrame | None = None) -> bool:
        """Apply a batch of new or revised documents (doc_id, source, lang, tokenizer, n_tokens, n_chars) and of deletes
        (doc_id, and tokenizer where only one of a document's counts goes).  False if the batch was applied before."""
        marks = self._segments()
        if batch in {b for m in marks for b in m["batches"]}:
            return False
        order = max((m["order"] for m in marks), default=0) + 1
        folder = f"segment-{order:08d}"
        drop_path(self.spark, f"{self.path}/{folder}")
        held = self._table("documents", _STATE, marks)
        new, loose = self._new(upserts)
        keys = new.select(*KEY) if deletes is None else new.select(*KEY).unionByName(self._gone(deletes, held)).distinct()
        old = _latest(held.join(keys, KEY, "left_semi")).where("alive")
        both = keys.join(_renamed(old, "o_").withColumn("_was", F.lit(True)), KEY, "left").join(new.withColumn("_is", F.lit(True)), KEY, "left")
        changed = both.where("_is or _was")
        state = changed.select(*KEY, *[F.when(F.col("_is"), F.col(c)).otherwise(F.col(f"o_{c}")).alias(c) for c in ("source", "lang", "n_tokens", "n_chars")], F.coalesce("_is", F.lit(False)).alias("alive"))
        one = F.lit(1).cast("long")
        rows = changed.select(
            F.explode(F.array(
                F.struct(F.col("_is").alias("on"), F.col("source").alias("source"), F.col("lang").alias("lang"), F.col("tokenizer").alias("tokenizer"), one.alias("n_docs"), F.col("n_tokens").alias("n_tokens"), F.col("n_chars").alias("n_chars")),
                F.struct(F.col("_was").alias("on"), F.col("o_source").alias("source"), F.col("o_lang").alias("lang"), F.col("tokenizer").alias("tokenizer"), (-one).alias("n_docs"), (-F.col("o_n_tokens")).alias("n_tokens"), (-F.col("o_n_chars")).alias("n_chars")),
            )).alias("d")
        ).where("d.on").select(*[f"d.{c}" for c in [*GROUP, *SUMS]])
        rows = rows.unionByName(loose.select(*GROUP, one.alias("n_docs"), "n_tokens", "n_chars"))
        state.write.mode("overwrite").parquet(f"{self.path}/{folder}/documents")
        rows.groupBy(*GROUP).agg(*[F.sum(c).alias(c) for c in SUMS]).coalesce(1).write.mode("overwrite").parquet(f"{self.path}/{folder}/deltas")
        self._mark(folder, {"order": order, "batches": [batch], "replaces": []})
        return True

    def compact(self) -> None:
        """Fold all segments into one; totals, documents and the ids of batches stay as they are."""
        marks = self._segments()
        if len(marks) < 2:
            return
        order = marks[-1]["order"]
        folder = f"compact-{order:08d}"
        drop_path(self.spark, f"{self.path}/{folder}")
        _latest(self._table("documents", _STATE, marks)).where("alive").write.mode("overwrite").parquet(f"{self.path}/{folder}/documents")
        self.totals().coalesce(1).write.mode("overwrite").parquet(f"{self.path}/{folder}/deltas")
        self._mark(folder, {"order": order, "batches": [b for m in marks for b in m["batches"]], "replaces": [m["folder"] for m in marks] + [f for m in marks for f in m["replaces"]]})
        for m in marks:
            drop_path(self.spark, f"{self.path}/{m['folder']}")

    def _new(self, upserts: DataFrame | None) -> tuple[DataFrame, DataFrame]:
        """A batch's rows, one per document and tokenizer; and those without a doc_id."""
        if upserts is None:
            upserts = self.spark.createDataFrame([], "doc_id long, tokenizer string, source string, lang string, n_tokens long, n_chars long")
        count = lambda c: F.coalesce(F.col(c).cast("long"), F.lit(0)).alias(c)
        rows = upserts.select(F.col("doc_id").cast("long").alias("doc_id"), *[F.col(c).cast("string").alias(c) for c in ("tokenizer", "source", "lang")], count("n_tokens"), count("n_chars"))
        last = F.max(F.struct("n_tokens", "n_chars", "source", "lang")).alias("_m")
        one = rows.where("doc_id is not null and tokenizer is not null").groupBy(*KEY).agg(last).select(*KEY, "_m.source", "_m.lang", "_m.n_tokens", "_m.n_chars")
        return one, rows.where("doc_id is null or tokenizer is null")

    def _gone(self, deletes: DataFrame, held: DataFrame) -> DataFrame:
        ids = deletes.select(F.col("doc_id").cast("long").alias("doc_id"), *([F.col("tokenizer").cast("string").alias("tokenizer")] if "tokenizer" in deletes.columns else [])).distinct()
        return held.select(*KEY).join(ids, ids.columns, "left_semi").distinct()


def _latest(states: DataFrame) -> DataFrame:
    """Each document's row of the last batch that has one."""
    row = F.struct("_order", "source", "lang", "n_tokens", "n_chars", "alive")
    return states.groupBy(*KEY).agg(F.max_by(row, "_order").alias("_s")).select(*KEY, *[F.col(f"_s.{c}").alias(c) for c in ("source", "lang", "n_tokens", "n_chars", "alive")])


def _renamed(rows: DataFrame, prefix: str) -> DataFrame:
    return rows.select(*KEY, *[F.col(c).alias(prefix + c) for c in ("source", "lang", "n_tokens", "n_chars")])
