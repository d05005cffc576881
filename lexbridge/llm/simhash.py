"""SimHash near-duplicates with bit-sliced comparison.

Fingerprints: the majority of the bits of the XXH64 hashes of a text's word shingles.  Links: fingerprints with at most
``radius`` differing bits.  Distinct fingerprints are cut into ``radius + 2`` bit ranges; two fingerprints within the
radius agree on at least two ranges, so every pair of ranges is a blocking key, and a pair of fingerprints is found in
some block.  Blocks of all sizes lie side by side in bit planes, 64 fingerprints a machine word.  Planes are compared with
themselves some places on, the distances of 64 pairs are summed by carry-save counters, and words whose pairs have all
exceeded the radius are abandoned.  A block gives a spanning forest of its links, never all pairs.  Blocks above ``most``
are cut again by ranges of their free bits, by the same argument, so no block is compared whole at quadratic cost.

Equal texts share one fingerprint and are compared once.  Defined results: null text is an empty one; texts without
words have fingerprint 0 and are linked like any other; rows with a null doc_id get a fingerprint and no component (and
link nothing); repeated rows are all returned, with equal values; other columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexbridge.llm.components import components
from lexbridge.llm.skew import join_names
from lexbridge.llm.tokens import release
from lexbridge.storage import Scratch, settle, small_batches


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """Words are runs without ASCII white space, A-Z lowered; repeats count; fewer words than a shingle make one."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    line = b" ".join(words)
    lens = np.fromiter(map(len, words), np.int64, len(words))
    start = np.cumsum(lens + 1) - lens - 1
    k = min(shingle, len(words))
    digest = xxhash.xxh64_digest
    raw = b"".join([digest(line[a:b], 42) for a, b in zip(start[: len(words) - k + 1].tolist(), (start + lens)[k - 1 :].tolist(), strict=True)])
    return int.from_bytes(_majority(np.frombuffer(raw, np.uint8).reshape(-1, 8)), "big")


_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.int64)


def _majority(rows: np.ndarray) -> bytes:
    """Bits set in more than half of the rows."""
    if len(rows) < 256:
        count = np.unpackbits(rows, axis=1).sum(axis=0, dtype=np.int64)
    else:
        count = np.concatenate([np.bincount(rows[:, c], minlength=256) @ _BITS for c in range(rows.shape[1])])
    return np.packbits(2 * count > len(rows)).tobytes()


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """(doc_id, fp) of every row; fp is the fingerprint as a signed long."""

    def read(batches):
        for batch in batches:
            fps = np.array([fingerprint(t.as_py(), shingle) for t in batch.column(1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps, pa.int64())], ["doc_id", "fp"])

    small_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(read, "doc_id long, fp long")


def ranges(bits: list[int], parts: int) -> list[list[int]]:
    """``bits`` cut into ``parts`` runs of about equal length."""
    cut = [round(i * len(bits) / parts) for i in range(parts + 1)]
    return [bits[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]


def _mask(bits: list[int]) -> int:
    return sum(1 << b for b in bits)


def bit_rows(fps: np.ndarray) -> np.ndarray:
    """64-bit numbers as rows of single bits."""
    return np.unpackbits(np.ascontiguousarray(fps, ">u8").view(np.uint8)).reshape(-1, 64)


def near(bits: np.ndarray, size: np.ndarray, radius: float | np.ndarray, lanes: int = 1 << 14):
    """Pairs (i, j), i < j, of the same block within the radius, some arrays at a time.

    ``bits`` has a row of bits per fingerprint; ``size`` the lengths of blocks that lie one after another.  ``radius`` is
    one number, or a number for each row: two rows' limit is then the mean of theirs, and pairs somewhat beyond it may
    come too.  Bits are stored as planes, 64 fingerprints a machine word, blocks side by side whatever their sizes.  A
    lane compares 64 fingerprints with those ``d`` places on; its distances are summed by carry-save counters, plane by
    plane, and the lane is left as soon as all its pairs of one block exceed the radius.
    """
    n, depth = bits.shape
    if n < 2:
        return
    words = -(-n // 64)
    left = np.zeros(words * 64, np.int64)  # places that follow in the same block
    left[:n] = np.repeat(np.cumsum(size), size) - np.arange(n) - 1
    reach = left.reshape(words, 64).max(axis=1)
    held = words + int(left.max()) // 64 + 2
    half = np.zeros(held * 64)
    half[:n] = np.asarray(radius) / 2
    half = half.reshape(held, 64).max(axis=1)
    padded = np.zeros((depth, held * 64), np.uint8)
    padded[:, :n] = bits.T
    planes = np.packbits(padded, axis=1, bitorder="little").view("<u8").astype(np.uint64)
    levels, full = int(2 * half.max() + 1).bit_length(), ~np.uint64(0)
    ends = np.cumsum(reach)
    for first in range(0, int(ends[-1]), lanes):
        number = np.arange(first, min(first + lanes, int(ends[-1])))
        word = np.searchsorted(ends, number, "right")
        shift = number - (ends - reach)[word] + 1
        gone = ~_packed(left.reshape(words, 64)[word] >= shift[:, None])
        far, low = word + shift // 64, (shift % 64).astype(np.uint64)
        high, count = np.uint64(63) - low, np.zeros((levels, len(word)), np.uint64)
        most = (half[word] + np.maximum(half[far], half[far + 1]) + 1e-9).astype(np.int64)
        for plane in range(depth):
            row = planes[plane]
            carry = row[word] ^ (row[far] >> low | row[far + 1] << high << np.uint64(1))
            for level in range(levels):
                count[level], carry = count[level] ^ carry, count[level] & carry
            gone |= carry
            if plane % 8 == 7 or plane == depth - 1:
                gone |= _above(count, most)
                keep = gone != full
                if not keep.all():
                    word, shift, far, low, high, most, gone, count = (x[..., keep] for x in (word, shift, far, low, high, most, gone, count))
                    if not len(word):
                        break
        if len(word):
            lane, bit = np.nonzero(np.unpackbits((~gone).astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
            i = word[lane] * 64 + bit
            yield i, i + shift[lane]


def _packed(rows: np.ndarray) -> np.ndarray:
    """Rows of 64 booleans as machine words."""
    return np.packbits(rows, axis=1, bitorder="little").view("<u8").astype(np.uint64).ravel()


class Roots:
    """Connected rows by the smallest of each component, updated by arrays of links."""

    def __init__(self, n: int):
        self.of = np.arange(n)

    def join(self, i: np.ndarray, j: np.ndarray) -> None:
        while True:
            a, b = self.of[i], self.of[j]
            open_ = a != b
            if not open_.any():
                return
            i, j, a, b = i[open_], j[open_], a[open_], b[open_]
            np.minimum.at(self.of, np.maximum(a, b), np.minimum(a, b))
            while not np.array_equal(deeper := self.of[self.of], self.of):
                self.of = deeper


def _above(count: np.ndarray, radius: np.ndarray) -> np.ndarray:
    """Lanes whose counters exceed their ``radius``."""
    more, equal = np.zeros_like(count[0]), np.full_like(count[0], ~np.uint64(0))
    for level in range(len(count) - 1, -1, -1):
        one = -(radius >> level & 1).astype(np.int64)
        one = one.view(np.uint64)  # all bits where the radius has this one
        more |= equal & count[level] & ~one
        equal &= ~(count[level] ^ one)
    return more


def link_blocks(fps: np.ndarray, size: np.ndarray, free: list[list[int]], radius: int, most: int = 512) -> np.ndarray:
    """For blocks of distinct fingerprints, one after another, that may differ only in their ``free`` bits: the number of
    the first fingerprint of each one's cluster.  Blocks above ``most`` are cut by ranges of their free bits until all
    are small, and blocks are compared side by side."""
    roots = Roots(len(fps))
    todo = [(np.arange(e - n, e), f) for e, n, f in zip(np.cumsum(size).tolist(), size.tolist(), free, strict=True) if n > 1]
    small: list[np.ndarray] = []
    while todo:
        at, bits = todo.pop()
        if len(bits) <= radius:
            roots.join(np.repeat(at[0], len(at) - 1), at[1:])
        elif len(at) <= most or len(bits) <= radius + 1:
            small.append(at)
        else:
            for part in ranges(bits, radius + 1):
                key = fps[at] & np.uint64(_mask(part))
                order = np.argsort(key, kind="stable")
                for own in np.split(order, np.flatnonzero(np.diff(key[order])) + 1):
                    if len(own) > 1:
                        todo.append((at[own], [b for b in bits if b not in part]))
    some, held = [], 0
    for k, at in enumerate(small):
        some.append(at)
        held += len(at)
        if held >= 1 << 16 or k == len(small) - 1:
            rows = np.concatenate(some)
            for i, j in near(bit_rows(fps[rows]), np.array([len(x) for x in some]), radius):
                roots.join(rows[i], rows[j])
            some, held = [], 0
    return roots.of


def links(fps: DataFrame, radius: int = 2) -> DataFrame:
    """Edges (a, b) that connect distinct fingerprints ``fp`` exactly as all links within ``radius`` do."""
    parts = ranges(list(range(64)), radius + 2)
    keys = [_mask(a + b) for a, b in combinations(parts, 2)]
    signed = lambda m: m - (1 << 64) if m >> 63 else m
    blocks = F.explode(F.array(*[F.struct(F.lit(i).alias("t"), F.col("fp").bitwiseAND(F.lit(signed(m)).cast("long")).alias("key")) for i, m in enumerate(keys)]))
    dealt = fps.select("fp").distinct().select("fp", blocks.alias("_b")).select("_b.t", "_b.key", "fp").repartition("t", "key").sortWithinPartitions("t", "key", "fp")
    free = [[b for b in range(64) if not m >> b & 1] for m in keys]

    def compare(batches):
        for t, key, fp in _whole_blocks(batches, 2):
            start = np.flatnonzero(np.concatenate([[True], (t[1:] != t[:-1]) | (key[1:] != key[:-1])]))
            size = np.diff(start, append=len(fp))
            many = np.repeat(size, size) > 1
            if not many.any():
                continue
            own, start, size = fp[many], start[size > 1], size[size > 1]
            root = link_blocks(own.view(np.uint64), size, [free[x] for x in t[start].tolist()], radius)
            linked = np.flatnonzero(root != np.arange(len(own)))
            if len(linked):
                yield pa.RecordBatch.from_arrays([pa.array(own[linked]), pa.array(own[root[linked]])], ["a", "b"])

    return dealt.mapInArrow(compare, "a long, b long")


def shingle_hashes(text: str | None, shingle: int = 5) -> np.ndarray:
    """Distinct 64-bit hashes of a text's word shingles, sorted; none for a text without words."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    line = b" ".join(words)
    lens = np.fromiter(map(len, words), np.int64, len(words))
    start = np.cumsum(lens + 1) - lens - 1
    k = min(shingle, len(words))
    digest = xxhash.xxh3_64_digest
    raw = b"".join([digest(line[a:b]) for a, b in zip(start[: len(words) - k + 1].tolist(), (start + lens)[k - 1 :].tolist(), strict=True)])
    return np.unique(np.frombuffer(raw, ">u8").astype(np.uint64))


def _signed(hashes: np.ndarray) -> pa.Array:
    return pa.array(hashes.view(np.int64), pa.int64())


def _node(hashes: np.ndarray) -> int:
    """Names a set of shingles: texts with the same set are one node."""
    return int(np.array(xxhash.xxh3_64_intdigest(hashes.tobytes()), np.uint64).view(np.int64))


SKETCH = [f"s{i}" for i in range(8)]


def _parities(hashes: np.ndarray) -> np.ndarray:
    """Parities of as many buckets as the set has shingles, or up to twice as many, 512 at least, as bytes."""
    size = max(512, 1 << max(0, len(hashes) - 1).bit_length())
    return np.packbits((np.bincount((hashes & np.uint64(size - 1)).astype(np.int64), minlength=size) & 1).astype(np.uint8))


def _folded(parities: np.ndarray, size: int) -> np.ndarray:
    """Parities of a set in buckets that fill only ``size`` bytes."""
    return np.bitwise_xor.reduce(parities.reshape(-1, size), axis=0)


def _apart(a: np.ndarray, b: np.ndarray) -> int:
    """In how many bits the parities of two sets differ: in no more than the sets have different shingles."""
    size = min(len(a), len(b))
    return int(np.bitwise_count(_folded(a, size) ^ _folded(b, size)).sum(dtype=np.int64))


def _simhash(hashes: np.ndarray) -> int:
    """The majority of the bits of a set of hashes, as a signed number; 0 for an empty set."""
    return int.from_bytes(_majority(hashes.astype(">u8").view(np.uint8).reshape(-1, 8)), "big", signed=True) if len(hashes) else 0


def _whole_blocks(batches, keys: int = 1, least: int = 50_000):
    """Columns of whole runs of the first ``keys`` columns' values, as numpy arrays."""
    held = None
    for batch in batches:
        now = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(batch.num_columns)]
        held = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
        if len(held[0]) > least:
            other = np.zeros(len(held[0]), bool)
            for column in held[:keys]:
                other |= column != column[-1]
            if other.any():
                last = int(np.flatnonzero(other)[-1]) + 1  # the last block may go on in the next batch
                yield [x[:last] for x in held]
                held = [x[last:] for x in held]
    if held is not None and len(held[0]):
        yield held


def similar_groups(docs: DataFrame, shingle: int = 5, similarity: float = 0.8, radius: int = 3, carry: str | None = None) -> DataFrame:
    """(doc_id, component_id, carried) of every row: components of all links between texts whose sets of word shingles have a
    Jaccard similarity of ``similarity`` or more.  No link is missed and none is made below it.

    Candidates come in three rounds, and every candidate is compared by all its shingles before it is a link.

    1. SimHash: texts of one fingerprint over their shingles, and fingerprints within ``radius`` bits, found as in
       ``links``.  This connects the near copies.
    2. SimHash at any useful radius misses some texts that are 0.8 alike, so blocks follow that miss none.  Shingles
       have one order for all texts, rare ones first.  Of two similar texts of n and m shingles, the first n -
       ceil(similarity * n) + 1 and the first m - ceil(similarity * m) + 1 have one in common; these are the keys.  Each
       member of a block that still holds several components is a candidate with the first of about its length.
    3. In blocks that even then hold several components, members of different ones are compared bit-sliced on 512-bit
       parity sketches, whose distance is at most the number of different shingles.  A pair stays a candidate while
       distance, lengths and the places of the common shingle leave room for enough common shingles.

    Of all rounds' candidates, those go first whose parities leave no room for enough common shingles: in 512 buckets,
    which are few for a long text, and then in a bucket or two for each shingle (a bit or two beside its 64).  So whole
    sets are made and shuffled for little more than the links.  Tables of all texts' keys go when the blocks are written.

    The order comes from counts in a sample of the texts, which bears on speed only.  Any order gives the same groups.
    ``carried`` is the text column ``carry`` of the row.  Rows with a null doc_id have no component and link nothing; a
    doc_id's repeated rows are texts of their own with one name; texts without words are one group.
    """
    scratch = Scratch(docs.sparkSession, "similar")
    need = similarity / (1 + similarity)
    spark = docs.sparkSession
    small_batches(spark)
    carried = F.col(carry).cast("string") if carry else F.lit(None).cast("string")
    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), carried.alias("carried"))

    def sampled(batches):
        for batch in batches:
            sets = [shingle_hashes(t.as_py(), shingle) for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([_signed(np.concatenate([np.zeros(0, np.uint64), *sets]))], ["h"])

    counts = some.where("pmod(xxhash64(doc_id), 16) = 0").select("text").mapInArrow(sampled, "h long").groupBy("h").count().where("count >= 3")
    common = counts.orderBy(F.desc("count"), "h").limit(100_000).toArrow()  # two numbers a row, never as Python objects
    common = np.stack([common.column(k).to_numpy().astype(np.int64) for k in range(2)], axis=1)
    common = common[np.argsort(common[:, 0].view(np.uint64))] if len(common) else common
    known, often = common[:, 0].copy().view(np.uint64), common[:, 1].copy()

    def read(batches):
        for batch in batches:
            rows = []
            for t in batch.column(1):
                h = shingle_hashes(t.as_py(), shingle)
                order = h
                if len(known) and len(h):
                    at = np.minimum(np.searchsorted(known, h), len(known) - 1)
                    order = h[np.lexsort((h, np.where(known[at] == h, often[at], 0)))]
                keys = order[: len(h) - int(np.ceil(similarity * len(h) - 1e-9)) + 1] if len(h) else h
                rows.append((_node(h), len(h), keys, _parities(h), _simhash(h)))
            size = np.cumsum([0] + [len(r[2]) for r in rows])
            keys = pa.ListArray.from_arrays(pa.array(size, pa.int32()), _signed(np.concatenate([np.zeros(0, np.uint64), *[r[2] for r in rows]])))
            sketch = np.array([_folded(r[3], 64).view(np.int64) for r in rows], np.int64).reshape(-1, 8)
            wide = pa.array([r[3].tobytes() for r in rows], pa.binary())
            node, n, fp = (pa.array([r[k] for r in rows], pa.int64()) for k in (0, 1, 4))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), node, n, fp, keys, wide, *[pa.array(sketch[:, k].copy()) for k in range(8)]], ["doc_id", "carried", "node", "n", "fp", "keys", "wide", *SKETCH])
        release()

    sketch_type = ", ".join(f"{c} long" for c in SKETCH)
    table = scratch.table(some.mapInArrow(read, f"doc_id long, carried string, node long, n long, fp long, keys array<long>, wide binary, {sketch_type}"), "texts")
    named = table.where("doc_id is not null")
    whole = scratch.table(named.groupBy("node").agg(F.min("doc_id").alias("doc_id"), *[F.first(c).alias(c) for c in ("n", "fp", "keys", "wide", *SKETCH)]), "whole")
    table = scratch.table(table.select("doc_id", "carried", "node"), "rows")
    nodes = scratch.table(whole.drop("keys"), "nodes")
    scratch.drop("texts")
    settle(spark)

    def hashes(batches):
        for batch in batches:
            sets = [shingle_hashes(t.as_py(), shingle) for t in batch.column(1)]
            size = np.cumsum([0] + [len(h) for h in sets])
            held = pa.ListArray.from_arrays(pa.array(size, pa.int32()), _signed(np.concatenate([np.zeros(0, np.uint64), *sets])))
            own = pa.array([_node(h) == x for h, x in zip(sets, batch.column(0).to_pylist(), strict=True)], pa.bool_())  # a doc_id may have several texts
            yield pa.RecordBatch.from_arrays([batch.column(0), held], ["node", "h"]).filter(own)
        release()

    def roomy(batches):
        """Candidates whose parities leave room for enough common shingles."""
        for batch in batches:
            na, nb = (batch.column(k).to_numpy().astype(np.int64) for k in (2, 3))
            apart = np.array([_apart(np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)) for x, y in zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), strict=True)], np.int64)
            yield batch.select(["a", "b", "na", "nb"]).filter(pa.array((na + nb - apart) / 2 >= need * (na + nb) - 1e-6))
        release()

    def similar(pairs: DataFrame, turn: int) -> DataFrame:
        """The candidates (a, b) that are similar, by all their shingles."""
        side = lambda x: nodes.select(F.col("node").alias(x), F.col("n").alias(f"n{x}"), F.col("wide").alias(f"w{x}"), *[F.col(c).alias(f"{c}{x}") for c in SKETCH])
        apart = sum((F.bit_count(F.col(f"{c}a").bitwiseXOR(F.col(f"{c}b"))) for c in SKETCH), F.lit(0))
        room = (F.col("na") + F.col("nb") - apart) / 2 >= need * (F.col("na") + F.col("nb")) - 1e-6
        ordered = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        left = scratch.table(ordered.join(side("a"), "a").join(side("b"), "b").where(room).select("a", "b", "na", "nb", "wa", "wb").mapInArrow(roomy, "a long, b long, na long, nb long"), f"pairs{turn}")
        wanted = left.select(F.explode(F.array("a", "b")).alias("node")).distinct().join(nodes.select("node", "doc_id"), "node")
        sets = scratch.table(some.join(wanted, "doc_id").select("node", "text").mapInArrow(hashes, "node long, h array<long>").dropDuplicates(["node"]), f"sets{turn}")
        both = left.join(sets.select(F.col("node").alias("a"), F.col("h").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("h").alias("y")), "b")
        same = F.size(F.array_intersect("x", "y"))
        found = scratch.table(both.select("a", "b", "na", "nb", same.alias("c")).where(F.col("c") / (F.col("na") + F.col("nb") - F.col("c")) >= similarity).select("a", "b"), f"links{turn}")
        scratch.drop(f"sets{turn}", f"pairs{turn}")
        settle(spark)
        return found

    heads = scratch.table(nodes.groupBy("fp").agg(F.min("node").alias("head")), "heads")
    alike = join_names(nodes.select("fp", "node"), heads, ["fp"]).where("node <> head").select(F.col("node").alias("a"), F.col("head").alias("b"))
    close = scratch.table(links(heads, radius), "close")
    side = lambda x: heads.select(F.col("fp").alias(x), F.col("head").alias(f"h{x}"))
    close = close.join(side("a"), "a").join(side("b"), "b").select(F.col("ha").alias("a"), F.col("hb").alias("b"))
    copies = similar(alike.unionByName(close), 0)
    grouped = scratch.table(components(copies, Scratch(spark, "copies")), "copies")
    keyed = whole.select("node", "n", "keys").join(grouped, "node", "left").select("node", "n", F.coalesce("component", "node").alias("comp"), F.posexplode("keys").alias("pos", "key"))
    dealt = keyed.select("key", "n", F.col("pos").cast("long").alias("pos"), "node", "comp").repartition("key").sortWithinPartitions("key", "n", "node")

    def members(batches):
        """Blocks of several components; ``star`` is the first member of about a member's length."""
        for key, n, pos, node, comp in _whole_blocks(batches):
            start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            mixed = np.repeat(np.minimum.reduceat(comp, start) != np.maximum.reduceat(comp, start), np.diff(start, append=len(key)))
            kind = np.floor(np.log(n) / np.log(1.1)).astype(np.int64)
            new = np.concatenate([[True], (key[1:] != key[:-1]) | (kind[1:] != kind[:-1])])
            star = np.flatnonzero(new)[np.cumsum(new) - 1]
            star = np.where(comp[star] == comp, node, node[star])  # a member of its star's component is no candidate
            if mixed.any():
                yield pa.RecordBatch.from_arrays([pa.array(x[mixed], pa.int64()) for x in (key, n, pos, node, star)], ["key", "n", "pos", "node", "star"])
        release()

    blocks = scratch.table(dealt.mapInArrow(members, "key long, n long, pos long, node long, star long"), "blocks")
    scratch.drop("whole")
    settle(spark)
    first = copies.unionByName(similar(blocks.where("node <> star").select(F.col("node").alias("a"), F.col("star").alias("b")), 1))
    grouped = scratch.table(components(first, Scratch(spark, "stars")), "stars")

    def rest(batches):
        """Candidates of a block that no link connects yet and that the filters leave."""
        for key, n, pos, node, star, comp, *sketch in _whole_blocks(batches):
            size = np.diff(np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])), append=len(key))
            words = np.stack(sketch, axis=1)
            bits = words.view(np.uint64)
            for i, j in near(np.unpackbits(words.view(np.uint8), axis=1), size, (1 - 2 * need) * 2 * n + 1e-6):
                total = need * (n[i] + n[j]) - 1e-6
                keep = (comp[i] != comp[j]) & (node[i] != star[j]) & (node[j] != star[i]) & (np.minimum(n[i] - pos[i], n[j] - pos[j]) >= total)
                i, j, total = i[keep], j[keep], total[keep]
                keep = (n[i] + n[j] - np.bitwise_count(bits[i] ^ bits[j]).sum(axis=1, dtype=np.int64)) / 2 >= total
                if keep.any():
                    pair = np.unique(np.sort(np.stack([node[i[keep]], node[j[keep]]], axis=1), axis=1), axis=0)
                    yield pa.RecordBatch.from_arrays([pa.array(pair[:, 0].copy()), pa.array(pair[:, 1].copy())], ["a", "b"])
        release()

    placed = blocks.join(grouped, "node", "left").withColumn("comp", F.coalesce("component", "node"))
    mixed = placed.groupBy("key").agg(F.min("comp").alias("_a"), F.max("comp").alias("_b")).where("_a <> _b").select("key")
    open_ = placed.join(mixed, "key", "left_semi").join(nodes.select("node", *SKETCH), "node").select("key", "n", "pos", "node", "star", "comp", *SKETCH)
    second = similar(open_.repartition("key").sortWithinPartitions("key", "n", "node").mapInArrow(rest, "a long, b long"), 2)
    linked = scratch.table(components(first.unionByName(second), scratch).withColumnRenamed("component", "_c"), "linked")
    lowest = linked.join(nodes.select("node", "doc_id"), "node").groupBy("_c").agg(F.min("doc_id").alias("lowest"))
    lowest = scratch.table(join_names(linked, lowest, ["_c"]).select("node", "lowest"), "lowest")
    names = nodes.select("node", "doc_id").join(lowest, "node", "left").select("node", F.coalesce("lowest", "doc_id").alias("component_id"))
    return join_names(table.select("doc_id", "carried", "node"), names, ["node"]).select("doc_id", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"), "carried")


def near_duplicates(docs: DataFrame, shingle: int = 3, radius: int = 2) -> DataFrame:
    """(doc_id, fp, component_id) of every row; a component is named by its smallest doc_id."""
    scratch = Scratch(docs.sparkSession, "simhash")
    table = scratch.table(fingerprints(docs, shingle), "fps")
    classes = scratch.table(table.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("first")), "classes")
    linked = scratch.table(components(links(classes, radius), scratch).withColumnRenamed("component", "_c"), "linked")
    named = linked.withColumnRenamed("node", "fp").join(classes, "fp").groupBy("_c").agg(F.min("first").alias("lowest"))
    lowest = scratch.table(join_names(linked, named, ["_c"]).select(F.col("node").alias("fp"), "lowest"), "lowest")
    names = classes.join(lowest, "fp", "left").select("fp", F.coalesce("lowest", "first").alias("component_id"))
    return join_names(table, names, ["fp"]).select("doc_id", "fp", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))
