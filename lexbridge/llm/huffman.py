"""Token ids in files: canonical length-limited Huffman blocks with bit-offset checkpoints.

``write_ids`` puts documents in ascending doc_id order (a range shuffle), encodes them, counts every id of the corpus,
builds one code book (package-merge; code lengths are limited so that a flat table decodes any code) and writes blocks.
A block stands alone: a header, its documents' ids and lengths, the bit offset of every ``STRIDE``-th id, and the bits.
Decoding follows all checkpoints of a block at once, one table look-up an id.  The folder holds

* ``blocks``: Parquet container rows (part, block, before, data); ``before`` counts the ids of the part before the block
* ``codebook``: (id, n, bits) of every id that occurs; the codes follow from the lengths
* ``parts``: ids of each part; parts are in document order.

Writers go through Spark's commit protocol, so a lost executor leaves no half file.  Null text is an empty document
(only the end id); null doc_ids come first; repeated rows are kept; an empty table gives an empty folder of tables;
other columns are ignored.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexbridge.llm.tokens import encoder, release, slices
from lexbridge.storage import Scratch, small_batches

STRIDE = 128
BLOCK_IDS = 1 << 19
MAX_BITS = 18
_HEAD = struct.Struct("<4sHHIQQI")  # mark, version, code limit, documents, ids, bits, bytes of the document table
_MARK = b"LXHB"


def code_lengths(counts: np.ndarray, limit: int = MAX_BITS) -> np.ndarray:
    """Optimal code lengths of at most ``limit`` bits for positive ``counts`` (package-merge)."""
    n = len(counts)
    if n <= 1:
        return np.ones(n, np.int64)
    if n > 1 << limit:
        raise ValueError(f"{n} symbols need codes longer than {limit} bits")
    order = np.argsort(counts, kind="stable")
    leaves = counts[order].astype(np.int64)
    weights, flags = leaves, [np.ones(n, bool)]
    for _ in range(limit - 1):
        pairs = weights[: len(weights) // 2 * 2].reshape(-1, 2).sum(axis=1)
        both = np.concatenate([leaves, pairs])
        turn = np.argsort(both, kind="stable")
        weights = both[turn]
        flags.append(turn < n)
    depth, take = np.zeros(n, np.int64), 2 * (n - 1)
    for flag in reversed(flags):
        own = int(flag[:take].sum())
        depth[:own] += 1
        take = 2 * (take - own)
    out = np.empty(n, np.int64)
    out[order] = depth
    return out


class CodeBook:
    """Canonical codes for (symbols, bits), with arrays for encoding and a flat table for decoding."""

    def __init__(self, symbols: np.ndarray, bits: np.ndarray):
        self.limit = max(1, int(bits.max(initial=1)))
        order = np.lexsort((symbols, bits))
        s, b = symbols[order].astype(np.int64), bits[order].astype(np.int64)
        width = 1 << (self.limit - b)
        top = np.cumsum(width) - width
        size = int(s.max(initial=0)) + 1
        self.packed = np.zeros(size, np.uint32)
        self.packed[s] = top >> (self.limit - b) << 5 | b
        self.table = np.zeros(1 << self.limit, np.int64)
        filled = np.repeat(s << 5 | b, width)
        self.table[: len(filled)] = filled

    def encode(self, ids: np.ndarray) -> tuple[bytes, int, np.ndarray]:
        """Bits, their number, and the bit offset of every STRIDE-th id."""
        if not len(ids):
            return b"", 0, np.zeros(0, np.uint64)
        both = self.packed[ids]
        size = (both & 31).astype(np.int64)
        code = (both >> 5).astype(np.uint64)
        end = np.cumsum(size)
        at = end - size
        word, shift = at >> 6, 64 - (at & 63) - size
        out = np.zeros(int(end[-1] - 1 >> 6) + 2, np.uint64)
        whole = code << np.maximum(shift, 0).astype(np.uint64)
        over = np.flatnonzero(shift < 0)
        whole[over] = code[over] >> (-shift[over]).astype(np.uint64)
        first = np.flatnonzero(np.diff(word, prepend=-1))
        out[word[first]] = np.bitwise_or.reduceat(whole, first)
        out[word[over] + 1] |= code[over] << (64 + shift[over]).astype(np.uint64)
        return out[:-1].astype(">u8").tobytes(), int(end[-1]), at[::STRIDE].astype(np.uint64)

    def decode(self, data: bytes, marks: np.ndarray, n: int) -> np.ndarray:
        """``n`` ids; all checkpoints advance together."""
        if not n:
            return np.zeros(0, np.int64)
        words = np.concatenate([np.frombuffer(data, ">u8").astype(np.uint64), np.zeros(2, np.uint64)])
        at, lanes = marks.astype(np.int64), len(marks)
        out = np.zeros((STRIDE, lanes), np.int32)
        down, last = np.uint64(64 - self.limit), n - (lanes - 1) * STRIDE
        for k in range(min(STRIDE, n)):
            if k == last:
                at = at[:-1]
            word, off = at >> 6, (at & 63).astype(np.uint64)
            entry = self.table[(words[word] << off | words[word + 1] >> np.uint64(1) >> (np.uint64(63) - off)) >> down]
            out[k, : len(at)] = entry >> 5
            at = at + (entry & 31)
        return out.T.reshape(-1)[:n]


def write_block(book: CodeBook, docs: list[int | None], lens: list[int], ids: np.ndarray) -> bytes:
    bits, n_bits, marks = book.encode(ids)
    held = np.array([-(1 << 63) if d is None else d for d in docs], "<i8")
    table = zlib.compress(held.tobytes() + np.array(lens, "<i8").tobytes(), 1)
    return _HEAD.pack(_MARK, 1, book.limit, len(docs), len(ids), n_bits, len(table)) + table + marks.astype("<u8").tobytes() + bits


def read_block(book: CodeBook, data: bytes) -> tuple[list[int | None], np.ndarray, np.ndarray]:
    """Documents, their numbers of ids, and all ids."""
    mark, version, _, n_docs, n, _, size = _HEAD.unpack_from(data)
    if mark != _MARK or version != 1:
        raise ValueError("this is no block of version 1")
    at = _HEAD.size
    both = np.frombuffer(zlib.decompress(data[at : at + size]), "<i8")
    lanes = -(-n // STRIDE)
    marks = np.frombuffer(data, "<u8", lanes, at + size)
    ids = book.decode(data[at + size + 8 * lanes :], marks, n)
    return [None if d == -(1 << 63) else d for d in both[:n_docs].tolist()], both[n_docs:], ids


def _sorted_ids(docs: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """Documents' ids in order; the last row of a task has width 0 and holds the counts of its ids instead."""
    names, kinds = ["part", "doc_id", "before", "n", "ids", "width"], [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int32()]

    def encode(batches):
        before, part_id, total = 0, None, np.zeros(1 << 16, np.int64)
        for batch in batches:
            done = 0
            for part in slices(batch.column(2)):
                ids, lens = encoder(tokenizer, 1_300_000).encode(part)
                seen = np.bincount(ids, minlength=len(total))
                seen[end_id] += len(part)
                total = seen + np.pad(total, (0, len(seen) - len(total)))
                ends = np.cumsum(lens + 1)
                whole = np.full(int(ends[-1]), end_id, np.int32)
                inner = np.ones(len(whole), bool)
                inner[ends - 1] = False
                whole[inner] = ids
                width = 2 if whole.max() < 1 << 16 else 4
                raw = whole.astype(f"<u{width}").tobytes()
                rows = [(before + e - n - 1, n + 1, raw[(e - n - 1) * width : e * width], width) for e, n in zip(ends.tolist(), lens.tolist(), strict=True)]
                before += int(ends[-1])
                cols = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.binary(), pa.int32()), strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(done, len(part)), batch.column(1).slice(done, len(part)), *cols], names)
                done += len(part)
            part_id = batch.column(0)[0].as_py() if len(batch) else part_id
        if part_id is not None:
            held = np.flatnonzero(total)
            counts = np.stack([held, total[held]], axis=1).astype("<i8").tobytes()
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((part_id, None, -1, 0, counts, 0), kinds, strict=True)], names)
        release()

    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    return dealt.select(F.spark_partition_id().alias("part"), "doc_id", "text").mapInArrow(encode, "part int, doc_id long, before long, n long, ids binary, width int")


def _count(table: DataFrame) -> DataFrame:
    """(id, n) over the whole corpus, from the count rows."""

    def spread(batches):
        for batch in batches:
            for raw in batch.column(0):
                both = np.frombuffer(raw.as_py(), "<i8").reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(both[:, 0]), pa.array(both[:, 1])], ["id", "n"])

    return table.where("width = 0").select("ids").mapInArrow(spread, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))


def write_ids(docs: DataFrame, path: str, tokenizer: str, end_id: int = 2) -> None:
    """Encode the texts of (doc_id, text) and write the folder described above."""
    spark = docs.sparkSession
    small_batches(spark)
    scratch = Scratch(spark, "huffman")
    table = scratch.table(_sorted_ids(docs, tokenizer, end_id), "ids")
    counts = _count(table).orderBy("id").toPandas()  # at most one row an id of the vocabulary
    limit = max(MAX_BITS, int(np.ceil(np.log2(max(2, len(counts))))) + 1)
    counts["bits"] = code_lengths(counts["n"].to_numpy(np.int64), limit)
    spark.createDataFrame(list(map(tuple, counts.astype("int64").to_numpy().tolist())), "id long, n long, bits long").coalesce(1).write.mode("overwrite").parquet(f"{path}/codebook")
    table.groupBy("part").agg(F.sum("n").alias("n_ids")).coalesce(1).write.mode("overwrite").parquet(f"{path}/parts")
    shared = spark.sparkContext.broadcast(counts[["id", "bits"]].to_numpy(np.int64))

    def blocks(batches):
        book = CodeBook(*shared.value.T)
        held: dict = {"part": None, "docs": [], "lens": [], "ids": [], "before": 0}

        def flush():
            data = write_block(book, held["docs"], held["lens"], np.concatenate(held["ids"]))
            return pa.RecordBatch.from_arrays([pa.array([held["part"]], pa.int32()), pa.array([held["before"]]), pa.array([data], pa.binary())], ["part", "before", "data"])

        size = 0
        for batch in batches:
            for part, doc, before, n, raw, width in zip(*(batch.column(k).to_pylist() for k in range(4)), batch.column(4), batch.column(5).to_pylist(), strict=True):
                if held["docs"] and (part != held["part"] or size >= BLOCK_IDS or before != held["before"] + size):
                    yield flush()
                    held, size = {"part": None, "docs": [], "lens": [], "ids": [], "before": 0}, 0
                if not held["docs"]:
                    held["part"], held["before"] = part, before
                held["docs"].append(doc)
                held["lens"].append(n)
                held["ids"].append(np.frombuffer(raw.as_py(), f"<u{width}"))
                size += n
        if held["docs"]:
            yield flush()

    table.where("width > 0").mapInArrow(blocks, "part int, before long, data binary").write.mode("overwrite").option("compression", "none").parquet(f"{path}/blocks")
    scratch.drop("ids")


def read_ids(spark: SparkSession, path: str, with_ids: bool = True) -> DataFrame:
    """Documents of a folder: doc_id, start (ids of all documents before it), n_tokens, ids_crc32 and, if asked, ids."""
    book = spark.read.parquet(f"{path}/codebook").select("id", "bits").toPandas().to_numpy(np.int64)
    totals = sorted(map(tuple, spark.read.parquet(f"{path}/parts").collect()))  # one row a part, not a document
    base, ids_before = {}, 0
    for part, n in totals:
        base[part] = ids_before
        ids_before += n
    shared = spark.sparkContext.broadcast((book.reshape(-1, 2), base))
    names, kinds = ["doc_id", "start", "n_tokens", "ids_crc32", "ids"], [pa.int64()] * 4 + [pa.list_(pa.int32())]
    keep = 5 if with_ids else 4

    def decode(batches):
        pairs, base = shared.value
        book = CodeBook(*pairs.T)
        for batch in batches:
            for part, before, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                docs, lens, ids = read_block(book, data.as_py())
                ends = np.cumsum(lens)
                raw = ids.astype("<u4")
                own = [raw[e - n : e] for e, n in zip(ends.tolist(), lens.tolist(), strict=True)]
                cols = [docs, base[part] + before + ends - lens, lens, [zlib.crc32(x.tobytes()) for x in own], [x.astype(np.int32) for x in own]]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols[:keep], kinds, strict=False)], names[:keep])

    return spark.read.parquet(f"{path}/blocks").select("part", "before", "data").mapInArrow(decode, "doc_id long, start long, n_tokens long, ids_crc32 long" + (", ids array<int>" if with_ids else ""))
