"""Embedding near-duplicates: cross-polytope hashing after fast Hadamard rotations, multiprobe buckets, verified pairs.

A rotation is three rounds of random signs and a Walsh-Hadamard transform.  A hash is the largest coordinate of the
rotated vector with its sign; a table combines ``hashes`` of them.  Every vector enters the buckets of all combinations
of its ``probes`` largest coordinates, so two vectors meet if one of these agrees.  Pairs that meet in a bucket of equal
label are compared by cosine in double precision; only pairs at or above the threshold are links.  A bucket's unrelated
pairs grow with the square of the collection: beyond some 10 million vectors a label take three hashes and more tables.

Equal vectors of a label are one class with a weight, compared once.  A pair of classes may meet in many buckets and is
counted in the first that both share, so links are counted without listing pairs; a bucket gives counts and a spanning
forest of its links.  Vectors that are null, empty, zero or hold null or non-finite components, and vectors without a
label or id, link with nothing; vectors of different lengths are not compared.  Repeated rows are vectors of their own.
Other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from itertools import product

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexbridge.llm.components import components
from lexbridge.llm.simhash import Roots
from lexbridge.llm.skew import join_names
from lexbridge.llm.tokens import release
from lexbridge.storage import Scratch


def hadamard(x: np.ndarray) -> np.ndarray:
    """Walsh-Hadamard transform of rows whose length is a power of two, not scaled."""
    n, d = x.shape
    step = 1
    while step < d:
        y = x.reshape(n, d // (2 * step), 2, step)
        x = np.stack((y[:, :, 0] + y[:, :, 1], y[:, :, 0] - y[:, :, 1]), axis=2).reshape(n, d)
        step *= 2
    return x


class CrossPolytope:
    def __init__(self, dim: int, tables: int = 6, hashes: int = 2, probes: int = 2, seed: int = 7):
        self.dim, self.tables, self.hashes, self.probes = dim, tables, hashes, min(probes, dim)
        self.width = 1 << max(0, (dim - 1).bit_length())
        self.signs = np.random.default_rng(seed).choice([-1.0, 1.0], (tables, hashes, 3, self.width))

    def tops(self, vectors: np.ndarray) -> np.ndarray:
        """(n, tables, hashes, probes): the largest coordinates of each rotation, with their signs, as numbers."""
        padded = np.zeros((len(vectors), self.width))
        padded[:, : self.dim] = vectors
        out = np.empty((len(vectors), self.tables, self.hashes, self.probes), np.int32)
        for t in range(self.tables):
            for h in range(self.hashes):
                y = padded
                for r in range(3):
                    y = hadamard(y * self.signs[t, h, r])
                size = np.abs(y)
                top = np.argpartition(-size, self.probes - 1, axis=1)[:, : self.probes] if self.probes < self.width else np.tile(np.arange(self.width), (len(y), 1))
                out[:, t, h] = top * 2 + (np.take_along_axis(y, top, 1) < 0)
        return out

    def codes(self, tops: np.ndarray) -> np.ndarray:
        """(n, tables * probes ** hashes) bucket numbers; those of a table are distinct from those of any other."""
        out = []
        for t in range(self.tables):
            for pick in product(range(self.probes), repeat=self.hashes):
                code = np.full(len(tops), t, np.int64)
                for h, p in enumerate(pick):
                    code = code * (2 * self.width) + tops[:, t, h, p]
                out.append(code)
        return np.stack(out, axis=1)


def first_meeting(a: np.ndarray, b: np.ndarray, code: np.ndarray, base: int) -> np.ndarray:
    """Whether ``code`` is the smallest bucket number that rows of ``a`` and ``b`` (from ``tops``) share.

    No earlier table may hold a value of every hash in common, and in the table of ``code`` no hash may have a smaller
    common value: numbers of a table are ordered by its first hash, then the next.
    """
    hashes, out = a.shape[2], np.ones(len(a), bool)
    own = code.copy()
    value = np.empty((len(code), hashes), np.int64)
    for h in range(hashes - 1, -1, -1):
        own, value[:, h] = np.divmod(own, base)
    for t in range(a.shape[1]):
        same = a[:, t, :, :, None] == b[:, t, :, None, :]
        here = own == t
        out &= ~((own > t) & same.any(axis=(2, 3)).all(axis=1))
        smaller = (same & (a[:, t, :, :, None] < value[:, :, None, None])).any(axis=(1, 2, 3))
        out &= ~(here & smaller)
    return out


def _prepared(rows: DataFrame, id_column: str, vector: str, label: str) -> DataFrame:
    """(id, label, dim, h1, h2, vec): usable vectors as bytes with a 128-bit hash; others have a null vec.

    Columns of floats stay float32, which is exact and half the size; all others are float64.
    """
    kind = np.float32 if dict(rows.dtypes)[vector] == "array<float>" else np.float64

    def read(batches):
        for batch in batches:
            one, two, dims, raw = [], [], [], []
            for v, y, i in zip(batch.column(2), batch.column(1), batch.column(0), strict=True):
                v = v.values.to_numpy(zero_copy_only=False).astype(kind) + kind(0) if v.is_valid and v.values.null_count == 0 and y.is_valid and i.is_valid else None
                ok = v is not None and len(v) > 0 and bool(np.isfinite(v).all()) and bool(v.any())
                h = xxhash.xxh3_128_intdigest(v.tobytes()) if ok else 0
                one.append(h >> 64)
                two.append(h & 0xFFFFFFFFFFFFFFFF)
                dims.append(len(v) if ok else 0)
                raw.append(v.tobytes() if ok else None)
            signed = [pa.array(np.array(x, np.uint64).view(np.int64)) for x in (one, two)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(dims, pa.int32()), *signed, pa.array(raw, pa.binary())], ["id", "label", "dim", "h1", "h2", "vec"])

    some = rows.select(F.col(id_column).cast("long").alias("id"), F.col(label).cast("long").alias("label"), F.col(vector).cast("array<float>" if kind is np.float32 else "array<double>").alias("v"))
    return some.mapInArrow(read, "id long, label long, dim int, h1 long, h2 long, vec binary")


def _hashed(classes: DataFrame, tables: int, hashes: int, probes: int) -> DataFrame:
    """``classes`` (label, dim, cid, n, vec) with tops, as bytes, and the array of bucket numbers."""

    def read(batches):
        made: dict[int, CrossPolytope] = {}
        for batch in batches:
            dims = batch.column(1).to_numpy()
            for dim in np.unique(dims).tolist():
                own = np.flatnonzero(dims == dim)
                part = batch.take(pa.array(own))
                raw = _matrix(part.column(4), dim)
                unit = raw / np.linalg.norm(raw / np.abs(raw).max(axis=1, keepdims=True), axis=1, keepdims=True) / np.abs(raw).max(axis=1, keepdims=True)
                lsh = made.setdefault(dim, CrossPolytope(dim, tables, hashes, probes))
                for a in range(0, len(own), 2048):
                    tops = lsh.tops(unit[a : a + 2048])
                    codes = lsh.codes(tops)
                    lists = pa.ListArray.from_arrays(pa.array(np.arange(len(codes) + 1) * codes.shape[1], pa.int32()), pa.array(codes.reshape(-1)))
                    held = pa.array([t.astype("<i2").tobytes() if lsh.width < 1 << 14 else t.astype("<i4").tobytes() for t in tops], pa.binary())
                    yield pa.RecordBatch.from_arrays([*part.slice(a, 2048).columns, held, lists], ["label", "dim", "cid", "n", "vec", "tops", "codes"])

    return classes.select("label", "dim", "cid", "n", "vec").mapInArrow(read, "label long, dim int, cid long, n long, vec binary, tops binary, codes array<long>")


def _matrix(raw: pa.Array, dim: int) -> np.ndarray:
    """Vectors stored as float32 or float64 bytes, as rows of double precision."""
    data = b"".join(raw.to_pylist())
    return np.frombuffer(data, np.float32 if len(data) == 4 * dim * len(raw) else np.float64).reshape(-1, dim).astype(np.float64)


def _near_in(vectors: np.ndarray, size: np.ndarray, second: np.ndarray, threshold: float, cells: int = 1 << 20):
    """Row numbers (i, j), i < j, of pairs of a block at or above ``threshold``; blocks lie one after another.

    ``second`` marks rows of a block's second side; a block with such rows compares the sides, not the rows of one.
    """
    unit = vectors / np.abs(vectors).max(axis=1, keepdims=True)
    norm = np.sqrt((unit**2).sum(axis=1))
    start = np.cumsum(size) - size
    crossed = np.logical_or.reduceat(second, start)
    for n in np.unique(size[size > 1]).tolist():
        for cross in (False, True):
            at = start[(size == n) & (crossed == cross)]
            step = max(1, cells // (n * n))
            for k in range(0, len(at), step):
                some = at[k : k + step]
                for r in range(0, n, max(1, cells // n)) if n * n > cells else (0,):
                    end = min(n, r + max(1, cells // n)) if n * n > cells else n
                    rows, cols = some[:, None] + np.arange(r, end), some[:, None] + np.arange(n)
                    dot = np.matmul(unit[rows], unit[cols].transpose(0, 2, 1)) / (norm[rows][:, :, None] * norm[cols][:, None, :])
                    block, i, j = np.nonzero(dot >= threshold)
                    i, j = rows[block, i], cols[block, j]
                    keep = i < j
                    if cross:
                        keep &= second[i] != second[j]
                    yield i[keep], j[keep]


def near_vectors(rows: DataFrame, threshold: float = 0.93, tables: int = 6, hashes: int = 2, probes: int = 2, id_column: str = "vec_id", vector: str = "embedding", label: str = "label", most: int = 4096) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row.

    Buckets of more than ``most`` classes (or a millionth of all entries, so that at most a million are broadcast) are
    cut into tiles, and every two tiles are a task's work, so that no bucket has to fit one task.
    """
    scratch = Scratch(rows.sparkSession, "vectors")
    table = scratch.table(_prepared(rows, id_column, vector, label), "vectors")
    classes = table.where("vec is not null").groupBy("label", "dim", "h1", "h2").agg(F.min("id").alias("cid"), F.count("*").alias("n"), F.first("vec").alias("vec"))
    classes = scratch.table(classes, "classes")
    hashed = scratch.table(_hashed(classes, tables, hashes, probes), "hashed")
    entries = hashed.select("label", "dim", F.explode("codes").alias("code"), "cid", "n", "vec", "tops")
    sizes = scratch.table(entries.groupBy("label", "dim", "code").agg(F.count("*").alias("held")).where("held > 1"), "sizes")
    total = sizes.agg(F.coalesce(F.sum("held"), F.lit(0))).first()[0]
    limit = max(most, total // 1_000_000)
    big = sizes.where(F.col("held") > limit).select("label", "dim", "code", F.ceil(F.col("held") / limit).cast("int").alias("m"))
    wide = entries.join(F.broadcast(big), ["label", "dim", "code"], "left")
    tile = F.pmod(F.xxhash64("cid"), F.col("m")).cast("int")
    others = F.when(F.col("m").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("m") - 1))
    wide = wide.withColumn("tile", F.coalesce(tile, F.lit(0))).withColumn("other", F.explode(others))
    wide = wide.select("label", "dim", "code", F.least("tile", "other").alias("t1"), F.greatest("tile", "other").alias("t2"), "cid", "n", "vec", "tops", (F.col("tile") > F.col("other")).alias("second"))
    keys = ["label", "dim", "code", "t1", "t2"]
    dealt = wide.repartition(*keys).sortWithinPartitions(*keys, "cid")

    def compare(batches):
        for whole in _whole_runs(batches, len(keys)):
            cols = [whole.column(k).to_numpy() for k in range(len(keys))]
            new = np.concatenate([[True], np.logical_or.reduce([c[1:] != c[:-1] for c in cols])])
            start = np.flatnonzero(new)
            size = np.diff(start, append=whole.num_rows)
            for dim in np.unique(cols[1][start][size > 1]).tolist():
                own = np.flatnonzero(np.repeat((cols[1][start] == dim) & (size > 1), size))
                part = whole.take(pa.array(own))
                cid, n, code = (part.column(c).to_numpy() for c in ("cid", "n", "code"))
                raw = b"".join(part.column("tops").to_pylist())
                tops = np.frombuffer(raw, "<i2" if len(raw) == 2 * len(own) * tables * hashes * min(probes, dim) else "<i4").reshape(len(own), tables, hashes, -1)
                second = part.column("second").to_numpy(zero_copy_only=False)
                roots, found, base = Roots(len(own)), np.zeros(len(own), np.int64), 2 << max(0, (dim - 1).bit_length())
                for i, j in _near_in(_matrix(part.column("vec").combine_chunks(), dim), size[(cols[1][start] == dim) & (size > 1)], second, threshold):
                    roots.join(i, j)
                    for k in range(0, len(i), 1 << 18):
                        a, b = i[k : k + (1 << 18)], j[k : k + (1 << 18)]
                        met = first_meeting(tops[a], tops[b], code[a], base)
                        found += np.bincount(a[met], n[b[met]], len(own)).astype(np.int64) + np.bincount(b[met], n[a[met]], len(own)).astype(np.int64)
                some = (found > 0) | (roots.of != np.arange(len(own)))
                if some.any():
                    yield pa.RecordBatch.from_arrays([pa.array(cid[some]), pa.array(cid[roots.of[some]]), pa.array(found[some])], ["node", "root", "n"])
        release()

    found = scratch.table(dealt.mapInArrow(compare, "node long, root long, n long"), "links")
    linked = components(found.select(F.col("node").alias("a"), F.col("root").alias("b")), scratch)
    counted = found.groupBy(F.col("node").alias("cid")).agg(F.sum("n").alias("linked"))
    named = classes.drop("vec").join(counted, "cid", "left").join(linked.withColumnRenamed("node", "cid"), "cid", "left")
    named = named.select("label", "dim", "h1", "h2", (F.col("n") - 1 + F.coalesce("linked", F.lit(0))).alias("n_links"), F.coalesce("component", "cid").alias("component_id"))
    out = join_names(table.drop("vec"), named, ["label", "dim", "h1", "h2"])
    component = F.coalesce("component_id", "id")
    return out.select(F.col("id").alias("vec_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (F.col("id") == component).alias("kept"))


def _whole_runs(batches, keys: int, least: int = 8192):
    """Tables of whole runs of the first ``keys`` columns' values."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if batch.num_rows:
            held.append(batch)
        if sum(x.num_rows for x in held) > least:
            whole = pa.Table.from_batches(held)
            other = np.zeros(whole.num_rows, bool)
            for k in range(keys):
                column = whole.column(k).to_numpy()
                other |= column != column[-1]
            if other.any():
                last = int(np.flatnonzero(other)[-1]) + 1
                yield whole.slice(0, last)
                held = whole.slice(last).combine_chunks().to_batches()
    if held:
        yield pa.Table.from_batches(held)
