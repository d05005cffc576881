"""Word pairs by blocks of source words: scores and lists of all candidates without a row for every pair of words.

A block is some source words of a language pair.  Signatures are packed by key: a row holds the block's words that have a
key and all candidates that have it, so what is shuffled is signatures, and not their products.  A task adds up the
products of its block in one dense table, cuts each source word's lists there, and returns one row a source word.
Blocks shrink as the candidates grow, so that a table of sums stays under 64 MB.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexbridge.functions.text import CYRILLIC, LATIN
from lexbridge.operators.signals import SIGNALS
from lexbridge.storage import Scratch, small_batches

CELLS, MOST = 1 << 23, 512
COSINES = [s for s in SIGNALS if s not in ("edit", "freq")]
WIDE = [*[c for s in COSINES for c in (s, f"rr_{s}")], "rr_edit", "rr_freq", "edit", "freq"]


def round6(x: np.ndarray) -> np.ndarray:
    """Six places, halves away from zero, of numbers that are not negative."""
    return np.floor(x * 1e6 + 0.5) / 1e6


class Spelled:
    """Edit distances of a word to many words at once, by bit-parallel columns over all of them."""

    def __init__(self, words: list[str]):
        self.lens = np.array([len(w) for w in words], np.int64)
        self.order = np.argsort(-self.lens, kind="stable")
        wide = max(int(self.lens.max(initial=0)), 1)
        codes = np.array(words, f"U{wide}").view(np.uint32).reshape(len(words), wide)[self.order]
        self.letters, flat = np.unique(codes, return_inverse=True)
        self.columns = np.ascontiguousarray(flat.reshape(codes.shape).T)
        self.active = [int((self.lens > j).sum()) for j in range(wide)]

    def distances(self, word: str) -> np.ndarray:
        m, own = len(word), np.array([ord(c) for c in word], np.uint32)
        last = np.full(len(self.lens), m, np.int64)
        if m and m <= 64:
            kind = np.uint16 if m <= 16 else np.uint32 if m <= 32 else np.uint64
            table = np.zeros(len(self.letters), kind)
            for i, c in enumerate(own):
                table[self.letters == c] |= kind(1 << i)
            top, one = kind(1 << (m - 1)), kind(1)
            plus, minus = np.full(len(last), ~kind(0)), np.zeros(len(last), kind)
            for column, n in zip(self.columns, self.active, strict=True):
                p, q, eq = plus[:n], minus[:n], table[column[:n]]
                across = (((eq & p) + p) ^ p) | eq
                down = eq | q
                up, low = q | ~(across | p), p & across
                last[:n] += ((up & top) != 0).astype(np.int8) - ((low & top) != 0).astype(np.int8)
                up, low = (up << one) | one, low << one
                plus[:n], minus[:n] = low | ~(down | up), up & down
        else:  # letter by letter, for words of more than 64 letters
            before = [np.full(len(last), i, np.int64) for i in range(m + 1)]
            for j, (column, n) in enumerate(zip(self.columns, self.active, strict=True)):
                now = [np.full(n, j + 1, np.int64)]
                for i in range(m):
                    now.append(np.minimum(np.minimum(now[i], before[i + 1][:n]) + 1, before[i][:n] + (self.letters[column[:n]] != own[i])))
                for i in range(m + 1):
                    before[i][:n] = now[i]
            last = before[m]
        out = np.empty_like(last)
        out[self.order] = last
        return out


def first_places(values: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of the smallest ``values`` up to rank ``n``, with their ranks; equal values share a rank."""
    at = np.arange(len(values))
    if len(values) > n:
        at = np.flatnonzero(values <= np.partition(values, n - 1)[n - 1])
    kept = values[at]
    return at, np.searchsorted(np.sort(kept), kept) + 1


def _packed(w_source: DataFrame, w_targets: DataFrame, signatures: dict[str, tuple[DataFrame, DataFrame]], scratch: Scratch, label: str) -> DataFrame:
    """Rows of blocks: (pair_id, block, sig, ord, f_no, f_val, e_no, e_val, fs, es), sorted in their partitions.

    A block's first row has the words and their frequencies; a signal's first has the candidates' norms.
    """
    number = lambda x: (F.row_number().over(Window.partitionBy("pair_id").orderBy(x)) - 1).cast("int")  # noqa: E731  (vocabularies: bounded by the language)
    targets = scratch.table(w_targets.select("pair_id", F.col("e").alias("word"), "rel", number("e").alias("no")), f"{label}_e")
    most = max((r["n"] for r in targets.groupBy("pair_id").agg(F.count("*").alias("n")).collect()), default=1)  # a row a pair
    rows = max(1, min(MOST, CELLS // most))
    source = scratch.table(w_source.select("pair_id", F.col("f").alias("word"), "rel", number("f").alias("_n")).select("pair_id", "word", "rel", F.floor(F.col("_n") / rows).cast("int").alias("block"), (F.col("_n") % rows).cast("int").alias("no")), f"{label}_f")
    flat = lambda value, *more: F.sort_array(F.collect_list(F.struct("no", value.alias("v"), *more)))

    def row(df: DataFrame, sig: int, order: int, **given) -> DataFrame:
        kinds = {"f_no": "array<int>", "f_val": "array<double>", "e_no": "array<int>", "e_val": "array<double>", "fs": "array<string>", "es": "array<string>"}
        return df.select("pair_id", "block", F.lit(sig).alias("sig"), F.lit(order).alias("ord"), *[given.get(k, F.lit(None)).cast(t).alias(k) for k, t in kinds.items()])

    blocks = source.groupBy("pair_id", "block").agg(flat(F.col("rel"), F.col("word")).alias("f"))
    names = targets.groupBy("pair_id").agg(flat(F.col("rel"), F.col("word")).alias("e"))
    out = [row(blocks.join(names, "pair_id", "left"), -1, 0, f_val=F.col("f.v"), fs=F.col("f.word"), e_val=F.col("e.v"), es=F.col("e.word"))]
    for k, (a, b) in enumerate(signatures.values()):
        ours = scratch.table(b.join(targets.select("pair_id", "word", "no"), ["pair_id", "word"]).select("pair_id", "key", "no", "c"), f"{label}_sig{k}")
        norms = ours.groupBy("pair_id", "no").agg(F.sqrt(F.sum(F.col("c") * F.col("c"))).alias("norm")).groupBy("pair_id").agg(flat(F.col("norm")).alias("e"))
        left = a.join(source.select("pair_id", "word", "block", "no"), ["pair_id", "word"]).groupBy("pair_id", "key", "block").agg(flat(F.col("unit")).alias("f"))
        right = ours.groupBy("pair_id", "key").agg(flat(F.col("c")).alias("e"))
        out.append(row(blocks.select("pair_id", "block").join(norms, "pair_id"), k, 0, e_no=F.col("e.no"), e_val=F.col("e.v")))
        out.append(row(left.join(right, ["pair_id", "key"]), k, 1, f_no=F.col("f.no"), f_val=F.col("f.v"), e_no=F.col("e.no"), e_val=F.col("e.v")))
    places = source.select("pair_id", "block").distinct().withColumn("_p", (F.row_number().over(Window.orderBy("pair_id", "block")) - 1).cast("int"))  # a row a block
    places = scratch.table(places, f"{label}_places")
    spread = max(1, places.count())
    rows_of = reduce(DataFrame.unionByName, out).join(F.broadcast(places), ["pair_id", "block"])
    return rows_of.repartitionById(spread, F.col("_p")).drop("_p").sortWithinPartitions("pair_id", "block", "sig", "ord")


def _groups(batches, n_signals: int):
    """(pair, f words, f values, e words, e values, sums) of each block; ``sums`` gives the signals' rounded tables one by one."""
    rows = (r for batch in batches for r in _rows(batch))
    now = next(rows, None)
    while now is not None:
        pair, block, _, _, _, f_val, _, e_val, fs, es = now
        fs, es = fs.as_py(), (es.as_py() if es.is_valid else [])
        f_rel, e_rel = np.array(f_val), np.array(e_val) if es else np.zeros(0)
        now = next(rows, None)

        def sums():
            nonlocal now
            for k in range(n_signals):
                total, norm = np.zeros((len(fs), len(es))), np.ones(len(es))
                while now is not None and now[:3] == (pair, block, k):
                    f_no, x, e_no, y = now[4:8]
                    if now[3] == 0:
                        norm[e_no] = y
                    else:
                        y = y / norm[e_no]
                        for f, v in zip(f_no.tolist(), x.tolist(), strict=True):
                            total[f, e_no] += v * y  # a key has a word once
                    now = next(rows, None)
                yield total

        yield pair, fs, f_rel, es, e_rel, sums()


def _rows(batch: pa.RecordBatch):
    """A batch's rows with numbers as numpy arrays."""
    heads = list(zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True))
    lists = []
    for k in range(4, 8):
        column = batch.column(k)
        flat = column.values.to_numpy(zero_copy_only=False)
        lists.append((column.offsets.to_numpy(), flat))
    for i, head in enumerate(heads):
        yield (*head, *[flat[at[i] : at[i + 1]] for at, flat in lists], batch.column(8)[i], batch.column(9)[i])


def _lists_of(cells: list[tuple[int, np.ndarray]], columns: dict[str, list[np.ndarray]], words: pa.Array) -> pa.Array:
    """An array of structs (e, numbers) a source word."""
    sizes = np.cumsum([0] + [len(at) for _, at in cells])
    at = np.concatenate([np.zeros(0, np.int64), *[at for _, at in cells]])
    fields = [words.take(pa.array(at, pa.int64())), *[pa.array(np.concatenate([np.zeros(0), *c]), pa.float64()) for c in columns.values()]]
    return pa.ListArray.from_arrays(pa.array(sizes, pa.int32()), pa.StructArray.from_arrays(fields, ["e", *columns]))


def _emit(pair: str, fs: list[str], es: pa.Array, rows, names: list[str], batch_cells: int = 50_000):
    """Record batches (pair_id, f, [n,] cands) of ``rows`` (f number, n, candidates, columns)."""
    cells, columns, f, n, held = [], {c: [] for c in names}, [], [], 0

    def flush():
        return pa.RecordBatch.from_arrays([pa.array([pair] * len(f)), pa.array(f, pa.string()), pa.array(n, pa.int32()), _lists_of(cells, columns, es)], ["pair_id", "f", "n", "cands"])

    for i, most, at, values in rows:
        f.append(fs[i])
        n.append(most)
        cells.append((i, at))
        for c, v in zip(names, values, strict=True):
            columns[c].append(v)
        held += len(at)
        if held >= batch_cells:
            yield flush()
            cells, columns, f, n, held = [], {c: [] for c in names}, [], [], 0
    if f:
        yield flush()


def cosine(a: DataFrame, b: DataFrame) -> DataFrame:
    """(pair_id, f, e, score) of all pairs with a common key, as ``sparse_cosine`` gives them."""
    spark = a.sparkSession
    small_batches(spark)
    words = lambda s, name: s.select("pair_id", F.col("word").alias(name)).distinct().withColumn("rel", F.lit(1.0))
    scratch = Scratch(spark, "blocks")
    a, b = scratch.table(a, "a"), scratch.table(b, "b")

    def run(batches):
        for pair, fs, _, es, _, sums in _groups(batches, 1):
            total = round6(next(sums))
            list(sums)
            rows = ((i, 0, at, [total[i, at]]) for i in range(len(fs)) if len(at := np.flatnonzero(total[i] > 0)))
            yield from _emit(pair, fs, pa.array(es, pa.string()), rows, ["score"])

    packed = _packed(words(a, "f"), words(b, "e"), {"one": (a, b)}, scratch, "cosine")
    return packed.mapInArrow(run, "pair_id string, f string, n int, cands array<struct<e: string, score: double>>").select("pair_id", "f", F.inline("cands"))


def lists(source: DataFrame, targets: DataFrame, signatures: dict[str, tuple[DataFrame, DataFrame]], names: tuple[str, ...], n: int | tuple[int, ...] = 1000, most: int | None = None, wide: bool = False) -> DataFrame:
    """(pair_id, f, n, cands): a row a source word with the union of its signals' lists of the first ``n``.

    Candidates are structs (e, score) in the order of rank fusion, the first ``most`` of them; with ``wide`` structs of
    the signals' scores and reciprocal ranks, where a list lacks the candidate 0, and of edit and frequency for all.
    """
    spark = source.sparkSession
    small_batches(spark)
    cosines, every = [s for s in names if s in signatures], (n,) if isinstance(n, int) else tuple(n)
    widest = max(every)
    spelled = source.select("pair_id", "f", "rel")

    def one(pair, fs, f_rel, es, e_rel, sums):
        found: list[dict[str, tuple]] = [{} for _ in fs]
        for name, total in zip(cosines, sums, strict=True):
            for i in range(len(fs)):
                values = round6(total[i])
                has = np.flatnonzero(values > 0)
                at, rank = first_places(-values[has], widest)
                found[i][name] = has[at], rank, values[has[at]]
        near = Spelled(es) if "edit" in names or wide else None
        logs = np.log(e_rel)
        for i, f in enumerate(fs):
            own, full = found[i], {}
            found[i] = {}
            if near:
                full["edit"] = round6(near.distances(roman(f)) / ((len(f) + near.lens) / 2.0))
            if "freq" in names or wide:
                full["freq"] = round6(np.abs(np.log(f_rel[i]) - logs))
            for name in ("edit", "freq"):
                if name in names:
                    own[name] = (*first_places(full[name], widest), None)
            for m in every:
                fused = np.zeros(len(es))
                for name in names:
                    at, rank, _ = own[name]
                    fused[at[rank <= m]] += 1.0 / rank[rank <= m]
                at = np.flatnonzero(fused)
                if wide:
                    columns = {c: np.zeros(len(es)) for c in WIDE}
                    for name in names:
                        to, rank, score = own[name]
                        columns[f"rr_{name}"][to[rank <= m]] = 1.0 / rank[rank <= m]
                        if score is not None:
                            columns[name][to[rank <= m]] = score[rank <= m]
                    columns |= full
                    yield i, m, at, [columns[c][at] for c in WIDE]
                else:
                    score = round6(fused[at] / len(names))
                    order = np.lexsort((at, -score))[:most]
                    yield i, m, at[order], [score[order]]

    letters = dict(zip(map(ord, CYRILLIC), LATIN, strict=True))
    roman = lambda word: word.translate(letters)
    fields = WIDE if wide else ["score"]

    def run(batches):
        for pair, fs, f_rel, es, e_rel, sums in _groups(batches, len(cosines)):
            yield from _emit(pair, fs, pa.array(es, pa.string()), one(pair, fs, f_rel, es, e_rel, sums), fields)

    packed = _packed(spelled, targets, {s: signatures[s] for s in cosines}, Scratch(spark, "blocks"), "lists")
    return packed.mapInArrow(run, "pair_id string, f string, n int, cands array<struct<e: string, " + ", ".join(f"{c}: double" for c in fields) + ">>")
