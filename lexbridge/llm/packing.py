"""Best-fit packing of token pieces into sequences of fixed capacity by bin completion.

Packing depends on lengths only, and there are at most ``capacity`` of them.  So the search runs on a histogram of
lengths (a bounded table, whatever the corpus), yields fillings with a repeat count, and the pieces find their places
by their rank within their length.  Ranks are dealt within (length, hash bucket), so that one very common length is
spread over many tasks.

Bin completion takes the largest length left, enumerates the undominated fillings of the rest of its bin, best fit
first, and goes on with each until nothing is left.  Solutions found are incumbents; a branch ends as soon as the volume
that is left cannot be packed in fewer bins than the incumbent has, which is a bound on its waste.

Defined results: null text is an empty document (one piece: the end id); a null doc_id is kept as it is; repeated rows
are packed as often as they occur; an empty table packs into nothing; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexbridge.llm.tokens import encoder, release, slices
from lexbridge.storage import Scratch, small_batches

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def token_pieces(docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int = 1, with_ids: bool = False) -> DataFrame:
    """One row per piece of at most ``capacity`` ids of each document of (doc_id, text); ``with_ids`` adds the ids."""

    def cut(batches):
        for batch in batches:
            done = 0
            for part in slices(batch.column(1)):
                ids, lens = encoder(tokenizer).encode(part)
                rows, at = [], 0
                for doc, n in zip(batch.column(0).slice(done, len(part)).to_pylist(), lens.tolist(), strict=True):
                    own = np.append(ids[at : at + n], end_id).astype("<u4")
                    at += n
                    for k in range(0, n + 1, capacity):
                        piece = own[k : k + capacity]
                        rows.append((doc, k // capacity, k, len(piece), zlib.crc32(piece.tobytes()), piece.astype(np.int32)))
                done += len(part)
                cols = list(zip(*rows, strict=True))
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32()))
                names = ("doc_id", "piece", "start", "length", "ids_crc32", "ids")
                keep = 6 if with_ids else 5
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols[:keep], kinds, strict=False)], names[:keep])
        release()

    small_batches(docs.sparkSession)
    found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return found.mapInArrow(cut, PIECES + (", ids array<int>" if with_ids else ""))


def undominated(chosen: list[int], count: np.ndarray, room: int) -> tuple[int, ...]:
    """``chosen``, or the filling that dominates it and that no further one does.

    A filling is dominated if an unused length fits beside it, or if one of its lengths, or two of them together, can
    give way to one unused length that takes at least as much room and still fits: whatever the filling achieves, the
    other achieves too, and it leaves smaller lengths for later.
    """
    chosen, free = list(chosen), count[: room + 1].copy()
    for x in chosen:
        free[x] -= 1
    waste = room - sum(chosen)
    while True:
        upto = np.cumsum(free > 0)
        last = lambda high: int(np.flatnonzero(free[: high + 1])[-1])
        if waste and upto[waste]:
            out, into = [], last(waste)
        else:
            kinds = np.array(sorted(set(chosen)), np.int64)
            grown = kinds[upto[np.minimum(kinds + waste, room)] > upto[np.minimum(kinds, room)]] if waste and len(kinds) else kinds[:0]
            if len(grown):
                out, into = [int(grown[-1])], last(min(int(grown[-1]) + waste, room))
            else:
                i, j = np.triu_indices(len(kinds))
                twice = np.array([chosen.count(x) > 1 for x in kinds.tolist()], bool)
                keep = (i != j) | twice[i] if len(kinds) else np.zeros(0, bool)
                i, j = i[keep], j[keep]
                both = kinds[i] + kinds[j]
                joined = np.flatnonzero(upto[np.minimum(both + waste, room)] > upto[np.minimum(both - 1, room)]) if len(both) else both
                if not len(joined):
                    return tuple(sorted(chosen, reverse=True))
                k = int(joined[-1])
                out, into = [int(kinds[i[k]]), int(kinds[j[k]])], last(min(int(both[k]) + waste, room))
        for x in out:
            chosen.remove(x)
            free[x] += 1
        chosen.append(into)
        free[into] -= 1
        waste -= into - sum(out)


def fillings(count: np.ndarray, room: int, nodes: int = 100):
    """Undominated fillings of ``room`` with lengths from ``count``, one after another: perfect ones as they are found,
    then the others by their waste.  ``nodes`` bounds the steps of the search; one filling at least is found."""
    free, seen, later, steps = count[: room + 1].copy(), set(), [], 0

    def go(left: int, top: int, chosen: tuple[int, ...]):
        nonlocal steps
        steps += 1
        if 0 < left <= top and free[left] > 0:
            yield (*chosen, left)
            return  # one length that fits exactly dominates all other ways to fill what is left
        high, low = min(top, left - 1), (left + 1) // 2
        if high >= low:
            a = np.arange(high, low - 1, -1)
            pair = (free[a] > 0) & (free[left - a] > 0)
            if left % 2 == 0 and a[-1] == low:
                pair[-1] = free[low] > 1
            for x in a[pair].tolist():
                yield (*chosen, x, left - x)
                steps += 1
                if steps > nodes:
                    return
        fits = np.flatnonzero(free[: min(top, left) + 1])[::-1]
        if not len(fits):
            later.append((left, chosen))
        for x in fits.tolist():
            if steps > nodes:
                later.append((left, chosen))
                return
            free[x] -= 1
            yield from go(left - x, x, (*chosen, x))
            free[x] += 1

    def found():
        yield from go(room, room, ())
        for _, chosen in sorted(set(later)):
            yield chosen

    for chosen in found():
        key = undominated(chosen, count, room)
        if key not in seen:
            seen.add(key)
            yield key


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Bins needed at least: by volume, or with small items unable to fill the gaps of large ones."""
    size = np.array(sorted(counts)), np.array([counts[k] for k in sorted(counts)])
    total = int((size[0] * size[1]).sum())
    found = -(-total // capacity)
    for k in range(1, capacity // 2 + 1, max(1, capacity // 256)):
        big, mid, low = size[0] > capacity - k, (size[0] > capacity / 2) & (size[0] <= capacity - k), (size[0] >= k) & (size[0] <= capacity / 2)
        n_mid = int(size[1][mid].sum())
        slack = n_mid * capacity - int((size[0] * size[1])[mid].sum())
        found = max(found, int(size[1][big].sum()) + n_mid + max(0, -(-(int((size[0] * size[1])[low].sum()) - slack) // capacity)))
    return found


def best_fit_bins(counts: dict[int, int], capacity: int) -> int:
    """How many bins best-fit decreasing takes, for any number of items: only how many bins have which room is kept.

    Items of one length go to the tightest bins one after another, and a bin that took one is the tightest until it has
    no more room for the length.
    """
    bins = [0] * capacity + [sum(counts.values())]
    for x, n in sorted(counts.items(), reverse=True):
        for room in [r for r in range(x, capacity + 1) if bins[r]]:
            each = room // x
            took = min(n, bins[room] * each)
            full, rest = divmod(took, each)
            bins[room] -= full + (rest > 0)
            bins[room - each * x] += full
            if rest:
                bins[room - rest * x] += 1
            n -= took
            if not n:
                break
    return sum(bins[:capacity])


def best_fit_groups(counts: dict[int, int], capacity: int) -> Counter:
    """The fillings of ``best_fit_bins`` and how often each occurs; equal bins are filled together."""
    held: list[Counter] = [Counter() for _ in range(capacity + 1)]  # by the room that is left
    some = np.zeros(capacity + 1, bool)

    def fill(chosen: tuple[int, ...], room: int, bins: int, x: int, n: int) -> None:
        """``n`` items of length ``x`` into ``bins`` equal bins, each as full as it gets before the next."""
        each = room // x
        for k, times in ((each, n // each), (n % each, 1 if n % each else 0), (0, bins - -(-n // each))):
            if times:
                held[room - k * x][chosen + (x,) * k] += times
                some[room - k * x] = True

    for x, n in sorted(counts.items(), reverse=True):
        for room in (np.flatnonzero(some[x:]) + x).tolist():
            if not n:
                break
            groups, held[room], some[room] = held[room], Counter(), False
            for chosen, bins in groups.items():
                took = min(n, bins * (room // x))
                fill(chosen, room, bins, x, took)
                n -= took
        if n:
            fill((), capacity, -(-n // (capacity // x)), x, n)
    return sum(held, Counter())


def best_fit(counts: dict[int, int], capacity: int) -> list[tuple[int, ...]]:
    """The bins of ``best_fit_groups``, one by one."""
    return list(best_fit_groups(counts, capacity).elements())


def bin_completion(counts: dict[int, int], capacity: int, nodes: int = 3000) -> list[tuple[tuple[tuple[int, int], ...], int]]:
    """Fillings ((length, how often), ...) with their repeat counts that use up ``counts`` exactly.

    Depth-first branch and bound over the histogram.  A node takes the largest length left and branches on the
    undominated fillings of the rest of its bin, repeated as often as the histogram allows.  It is pruned when the bins
    used and the volume left, which bounds the waste, cannot beat the incumbent; the first one is the
    first descent or, if that takes fewer bins, best-fit decreasing.  The search ends at the lower bound, or after
    ``nodes`` more nodes with the best solution so far.
    """
    count = np.zeros(capacity + 1, np.int64)
    for length, n in counts.items():
        count[length] = n
    if not counts:
        return []
    least, volume = lower_bound(counts, capacity), int((np.arange(capacity + 1) * count).sum())
    best, most = None, np.inf
    path: list[tuple[tuple[int, ...], int]] = []
    used, steps, tried = 0, 0, [0]  # tried: how many branches of each open node were taken; the last node's are held ready
    ready = _branches(count, capacity)
    while tried and (best is None or steps < nodes) and most > least:
        step = next(ready, None) if ready is not None else None
        if step is None:
            tried.pop()
            if path:
                filling, times = path.pop()
                used -= times
                volume += times * sum(filling)
                np.add.at(count, list(filling), times)
            ready = islice(_branches(count, capacity), tried[-1], None) if tried else None
            continue
        tried[-1] += 1
        steps += best is not None  # the first descent always ends
        filling, times = step
        np.subtract.at(count, list(filling), times)
        used, volume = used + times, volume - times * sum(filling)
        path.append((filling, times))
        if volume == 0 and used < most:
            first, best, most = best is None, Counter(), used
            for f, t in path:
                best[f] += t
            if first and most > least and best_fit_bins(counts, capacity) < most:
                best = best_fit_groups(counts, capacity)
                most = best.total()
        tried.append(0)
        ready = _branches(count, capacity) if volume > 0 and used - (-volume // capacity) < most else None
    return _listed(best)


def _branches(count: np.ndarray, capacity: int):
    """(filling with the largest length, how often) in the order they are tried; repeated as often as it can be, then once."""
    top = int(np.flatnonzero(count)[-1])
    count[top] -= 1
    found = fillings(count, capacity - top)
    count[top] += 1
    while True:
        count[top] -= 1  # a filling may not use the length it completes
        rest = next(found, None)
        count[top] += 1
        if rest is None:
            return
        whole = tuple(sorted((top, *rest), reverse=True))
        times = min(int(count[x]) // k for x, k in Counter(whole).items())
        yield whole, times
        if times > 1:
            yield whole, 1


def _listed(made: Counter) -> list[tuple[tuple[tuple[int, int], ...], int]]:
    return sorted(((tuple(sorted(Counter(f).items(), reverse=True)), n) for f, n in made.items()), reverse=True)


def place(pieces: DataFrame, capacity: int = 4096, per_task: int = 1_000_000) -> DataFrame:
    """``pieces`` (a table read often; any columns, with doc_id, piece, length) with sequence_id and offset.

    A length is dealt into hash buckets of at most about a thousandth of all pieces and at most ``per_task``, so a bucket
    is a small part of the work whatever the corpus, and the driver holds a number a bucket.
    """
    keep = pieces.columns
    if made := sorted({"_bucket", "_rank", "sequence_id", "offset"} & set(keep)):
        raise ValueError(f"pieces may not have columns {made}")
    per_length = np.zeros(capacity + 1, np.int64)
    for length, n in pieces.groupBy("length").count().collect():  # at most capacity rows
        per_length[length] = n
    size = min(per_task, max(500, int(per_length.sum()) // 1000))
    buckets = np.maximum(1, -(-per_length // size))
    begin = np.concatenate([[0], np.cumsum(buckets)])
    parts = F.element_at(F.lit(buckets.tolist()), F.col("length").cast("int") + 1)
    bucketed = pieces.withColumn("_bucket", F.pmod(F.xxhash64("doc_id", "piece"), parts).cast("int"))
    held = np.zeros(begin[-1], np.int64)
    for length, bucket, n in bucketed.groupBy("length", "_bucket").count().collect():  # at most capacity + 1000 + pieces / per_task rows
        held[begin[length] + bucket] = n
    base = np.concatenate([[0], np.cumsum(per_length)[:-1]])
    first = np.cumsum(held) - held  # buckets lie in the order of lengths
    slots, given, sequence = [], base.copy(), 0
    for filling, times in bin_completion({int(x): int(per_length[x]) for x in np.flatnonzero(per_length)}, capacity):
        offset = 0
        for length, k in filling:
            slots.append((given[length], sequence, k, offset))
            given[length] += k * times
            offset += k * length
        sequence += times
    table = np.array(sorted(slots), np.int64).reshape(-1, 4)
    shared = pieces.sparkSession.sparkContext.broadcast((first, begin, table))  # bounded by the capacity, and a number a bucket
    schema = ", ".join(f"`{n}` {t}" for n, t in pieces.dtypes) + ", sequence_id long, offset long"

    def put(frames):
        first, begin, table = shared.value
        for pdf in frames:
            at = first[begin[pdf["length"].to_numpy()] + pdf["_bucket"].to_numpy()] + pdf["_rank"].to_numpy() - 1
            slot = table[np.searchsorted(table[:, 0], at, "right") - 1]
            turn, k = at - slot[:, 0], slot[:, 2]
            out = pdf[keep].copy()
            out["sequence_id"], out["offset"] = slot[:, 1] + turn // k, slot[:, 3] + turn % k * pdf["length"].to_numpy()
            yield out

    rank = F.row_number().over(Window.partitionBy("length", "_bucket").orderBy("doc_id", "piece"))
    return bucketed.withColumn("_rank", rank).mapInPandas(put, schema)


def pack(docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int = 1) -> DataFrame:
    """Pieces of all documents with their places: the operator's table of spans."""
    scratch = Scratch(docs.sparkSession, "packing")
    return place(scratch.table(token_pieces(docs, tokenizer, capacity, end_id), "pieces"), capacity)


def sequences(docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int = 1) -> DataFrame:
    """The packed sequences themselves: sequence_id, n_pieces, ids.  A group holds at most ``capacity`` ids."""
    scratch = Scratch(docs.sparkSession, "packing")
    placed = place(scratch.table(token_pieces(docs, tokenizer, capacity, end_id, with_ids=True), "pieces"), capacity)
    parts = F.sort_array(F.collect_list(F.struct("offset", "ids")))
    return placed.groupBy("sequence_id").agg(F.count("*").alias("n_pieces"), F.flatten(F.transform(parts, lambda p: p["ids"])).alias("ids"))
