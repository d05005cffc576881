"""Exact ids of a Hugging Face tokenizer file, at several times the library's speed.

Running text repeats its words.  Each Arrow batch is cut at single spaces, the distinct chunks go through the library
once, and the ids of whole documents are gathered by numpy.  That is exact only where a space is always a boundary of
the tokenizer's own pre-tokenizer, so the cut depends on its kind:

* white space removed by the pre-tokenizer: every chunk stands alone; commas and full stops between a letter and white
  space are chunks of their own, and A-Z is lowered before the cut where the tokenizer lowers anyway;
* byte-level pattern with an optional leading space: single spaces stay with the word that follows, single line ends and
  closing punctuation and signs stand alone; a text with white space next to other white space, or with a NUL, goes
  through the library whole;
* anything else: every text goes through the library whole.

A full cache keeps the chunks that several batches had, unless they are many, so words that occur once do not cost the
common ones their places.  Null texts count as empty.  Nothing is cut off: a text of any length is encoded whole.
"""

from __future__ import annotations

import ctypes
import json
import os
import re
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_WS = r"[\s\p{Z}\x0b\x1c-\x1f\x{85}]"
_UNSAFE = rf"{_WS}{_WS}|^{_WS}|{_WS}$|\x00"
_CLOSING = r"([a-zA-Zß-öø-ÿ])([.,!$%&*#]+)([ \n]|$)"
_OPEN: dict[str, "ChunkEncoder"] = {}


def encoder(path: str, most_cached: int = 700_000) -> "ChunkEncoder":
    """One encoder per file and Python worker, so that its cache serves all of the worker's tasks."""
    if path not in _OPEN:
        _OPEN[path] = ChunkEncoder(path, most_cached)
    return _OPEN[path]


def release() -> None:
    """Give freed memory back at the end of a task: a Python worker lives on, beside those of later stages."""
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def slices(batch: pa.Array, most_bytes: int = 8 << 20):
    """Parts of a string array of about ``most_bytes`` each; a longer text is a part of its own."""
    size = np.cumsum(pc.fill_null(pc.binary_length(batch), 0).to_numpy(zero_copy_only=False))
    start = 0
    while start < len(batch):
        before = size[start - 1] if start else 0
        end = max(start + 1, int(np.searchsorted(size, before + most_bytes, "right")))
        yield batch.slice(start, end - start)
        start = end


class ChunkEncoder:
    def __init__(self, path: str, most_cached: int = 700_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(path)
        conf = json.loads(self.lib.to_str())
        self.kind, self.lowers = self._kind(conf), '"Lowercase"' in json.dumps(conf.get("normalizer"))
        self.added = [t["content"] for t in conf.get("added_tokens", [])]
        self.most_cached = most_cached
        # Chunks go to the library many at a time, with a joint between them that is one token wherever it stands.
        self.joint, odd = {"spaced": ("\n", r"\A\s*\Z|\S\s|\A[^\S ]"), "apart": (" \x01 ", r"\A\Z|\x01")}.get(self.kind, ("", r""))
        self.odd = re.compile(odd).search
        end = self.lib.encode(self.joint.strip(" "), add_special_tokens=False).ids
        self.mark = end[0] if len(end) == 1 else -2
        self._reset()

    @staticmethod
    def _kind(conf: dict) -> str:
        pre, norm = conf.get("pre_tokenizer") or {}, json.dumps(conf.get("normalizer"))
        if any(t["lstrip"] or t["rstrip"] or " " in t["content"] for t in conf.get("added_tokens", [])):
            return "whole"
        parts = pre.get("pretokenizers", [pre])
        if parts[0].get("type") == "Split" and parts[0]["behavior"] == "Removed" and parts[0]["invert"] and r"[^\s" in parts[0]["pattern"].get("Regex", "") and "Prepend" not in norm:
            return "apart"
        if len(parts) == 1 and pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and norm == "null":
            return "whole" if any(re.search(r"[a-zA-Zß-öø-ÿ][.,!$%&*#]", t["content"]) for t in conf.get("added_tokens", [])) else "spaced"
        return "whole"

    def _reset(self) -> None:
        self.known: dict[str, int] = {}
        self.starts, self.lens, self.flat, self.batches = (np.zeros(0, np.int32) for _ in range(4))

    def _shrink(self) -> None:
        """Keep the chunks of more than one batch, if these fill no more than half of the cache."""
        keep = np.flatnonzero(self.batches > 1)
        if 2 * len(keep) > self.most_cached:
            self._reset()
            return
        names = list(self.known)  # in the order of their places
        self.known = {names[k]: i for i, k in enumerate(keep.tolist())}
        first, self.lens = self.starts[keep], self.lens[keep]
        self.starts = (np.cumsum(self.lens) - self.lens).astype(np.int32)
        self.flat = self.flat[np.arange(self.lens.sum()) + np.repeat(first - self.starts, self.lens)]
        self.batches = np.ones(len(keep), np.int32)

    def _library(self, texts: list[str]) -> list[list[int]]:
        out: list[list[int]] = []
        for i in range(0, len(texts), 256):
            out += [e.ids for e in self.lib.encode_batch_fast(texts[i : i + 256], add_special_tokens=False)]
        return out

    def _joined(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids and lengths of chunks that hold nothing like the joint."""
        rows = [e.ids for e in self.lib.encode_batch_fast([self.joint.join(chunks[i : i + 512]) for i in range(0, len(chunks), 512)], add_special_tokens=False)]
        ids = np.fromiter(chain.from_iterable(chain(row, (-1,)) for row in rows), np.int32, sum(map(len, rows)) + len(rows))
        cut = np.flatnonzero((ids == self.mark) | (ids < 0))
        lens = np.diff(cut, prepend=-1) - 1
        if len(lens) != len(chunks):
            return self._join(self._library(chunks))
        return ids[(ids != self.mark) & (ids >= 0)], lens

    def _numbers(self, chunks: list[str]) -> np.ndarray:
        """The place of each of some different chunks in the cache; new ones are encoded."""
        if len(self.known) + len(chunks) > self.most_cached:
            self._shrink()
        if len(self.known) + len(chunks) > self.most_cached:
            self._reset()
        known = self.known
        new = [c for c in chunks if c not in known]
        if new:
            odd = [c for c in new if not c[c[:1] == " " :].isalpha() and self.odd(c)]  # letters are never odd
            if odd:
                aside = set(odd)
                new = [c for c in new if c not in aside] + odd
            even = len(new) - len(odd)
            parts = [self._joined(new[:even]), self._join(self._library(odd))]
            ids, lens = (np.concatenate([x[k] for x in parts]) for k in (0, 1))
            lens = lens.astype(np.int32)
            first = (len(self.flat) + np.cumsum(lens) - lens).astype(np.int32)
            known.update(zip(new, range(len(known), len(known) + len(new)), strict=True))
            self.starts, self.lens = np.concatenate([self.starts, first]), np.concatenate([self.lens, lens])
            self.flat = np.concatenate([self.flat, ids])
            self.batches = np.concatenate([self.batches, np.zeros(len(new), np.int32)])
        at = np.fromiter(map(known.__getitem__, chunks), np.int32, len(chunks))
        self.batches[at] += 1
        return at

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of an array of texts, end to end, and the number of ids of each."""
        texts = pc.fill_null(texts.cast(pa.string()), "")
        if self.kind == "whole":
            return self._join(self._library(texts.to_pylist()))
        if self.kind == "spaced":
            unsafe = pc.match_substring_regex(texts, _UNSAFE).to_numpy(zero_copy_only=False)
            if unsafe.any():
                return self._mixed(texts, unsafe)
        return self._chunked(texts)

    @staticmethod
    def _join(rows: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
        lens = np.fromiter(map(len, rows), np.int64, len(rows))
        return np.fromiter(chain.from_iterable(rows), np.int32, int(lens.sum())), lens

    def _mixed(self, texts: pa.Array, unsafe: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        parts = (self._chunked(texts.filter(pa.array(~unsafe))), self._join(self._library(texts.filter(pa.array(unsafe)).to_pylist())))
        lens = np.zeros(len(texts), np.int64)
        lens[~unsafe], lens[unsafe] = parts[0][1], parts[1][1]
        out = np.empty(int(lens.sum()), np.int32)
        of = np.repeat(unsafe, lens)
        out[~of], out[of] = parts[0][0], parts[1][0]
        return out, lens

    def _simpler(self, texts: pa.Array) -> pa.Array:
        """Texts of the same ids with fewer different chunks, for a tokenizer that removes white space."""
        lowered = pc.ascii_lower(texts)
        if self.lowers and not pc.any(pc.match_substring_regex(texts, r"\p{M}")).as_py() and not any(pc.any(pc.match_substring(lowered, t)).as_py() for t in self.added):
            texts = lowered  # a mark could compose with a capital otherwise, and an added token could appear
        return pc.replace_substring(pc.replace_substring_regex(texts, r"([a-zA-Zß-öø-ÿ])([.,]+)([ \n]|$)", r"\1 \2\3"), "\n", " ")

    @staticmethod
    def _parted(texts: pa.Array) -> pa.Array:
        """NUL wherever a byte-level pre-tokenizer is sure to cut."""
        texts = pc.replace_substring_regex(texts, _CLOSING, "\\1\0\\2\\3")
        return pc.replace_substring(pc.replace_substring(texts, " ", "\0 "), "\n", "\0\n\0")

    def _chunked(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        if not len(texts):
            return np.zeros(0, np.int32), np.zeros(0, np.int64)
        lists = pc.split_pattern(self._simpler(texts), " ") if self.kind == "apart" else pc.split_pattern(self._parted(texts), "\0")
        offsets = lists.offsets.to_numpy().astype(np.int64)
        offsets -= offsets[0]
        coded = lists.flatten().dictionary_encode()
        at = self._numbers(coded.dictionary.to_numpy(zero_copy_only=False).tolist())[coded.indices.to_numpy()]
        lens = self.lens[at]
        ends = np.cumsum(lens, dtype=np.int32)
        ids = np.arange(ends[-1], dtype=np.int32)
        ids += np.repeat(self.starts[at] - (ends - lens), lens)
        ids = self.flat[ids]
        before = np.concatenate([[0], ends]).astype(np.int64)
        return ids, before[offsets[1:]] - before[offsets[:-1]]
