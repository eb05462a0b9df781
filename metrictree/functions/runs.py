"""Sets of the runs of three words of a text, packed for Jaccard distances of one text against many.

An object is its text (words, one space between), compressed: a third of its size, and far less than its runs. A store numbers the words it holds and
so its runs; nothing is hashed, so distances are exact.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Up to so many different words, three numbers of words fit in one of 64 bits; above, pairs of words are numbered first.
WORDS = 1 << 21


def packed(text: str) -> bytes:
    return zlib.compress(text.encode(), 1)


def same_set(words: Sequence[str]) -> bytes:
    """Equal for texts with equal sets of runs."""
    return hashlib.sha256("\n".join(sorted(set(map(" ".join, zip(words, words[1:], words[2:]))))).encode()).digest()


class Asked:
    """A text as a query: its words, and the number of its different runs."""

    def __init__(self, obj: bytes):
        w = self.words = zlib.decompress(obj).split(b" ")
        self.n = len(set(zip(w, w[1:], w[2:])))


class Runs:
    """Texts by run: ``codes`` ascending, and for each the texts that have it (``texts`` from ``starts`` on)."""

    def __init__(self, objs: Sequence[bytes]):
        self.objs, self._last, self.pairs = list(objs), (None, None), None
        lists = pc.split_pattern(pa.array([zlib.decompress(x) for x in self.objs], pa.large_binary()), pattern=" ")
        coded = lists.flatten().dictionary_encode()
        self.index = {w: i for i, w in enumerate(coded.dictionary.to_pylist())}
        ids = coded.indices.to_numpy(zero_copy_only=False)
        text = np.repeat(np.arange(len(self.objs), dtype=np.int32), pc.list_value_length(lists).to_numpy(zero_copy_only=False))
        del lists, coded  # a store is the most that a task holds
        whole = text[2:] == text[:-2]  # a run ends with its text
        if len(self.index) > WORDS:
            self.pairs = np.unique(self._two(ids))
        run, text = self._numbers(ids)[whole], text[2:][whole]
        del ids, whole
        order = np.argsort(run, kind="stable")
        run, text = run[order], text[order]
        del order
        fresh = np.ones(len(run), bool)
        fresh[1:] = (run[1:] != run[:-1]) | (text[1:] != text[:-1])
        run, self.texts = run[fresh], text[fresh]
        first = np.ones(len(run), bool)
        first[1:] = run[1:] != run[:-1]
        self.codes, self.starts = run[first], np.append(np.flatnonzero(first), len(run))
        self.sizes = np.bincount(self.texts, minlength=len(self.objs))

    def __len__(self) -> int:
        return len(self.objs)

    def __getitem__(self, row: int) -> Asked:
        return Asked(self.objs[row])

    def __reduce__(self):
        return Runs, (self.objs,)

    def _two(self, ids: np.ndarray) -> np.ndarray:
        two = ids[:-1].astype(np.int64)
        two *= len(self.index)
        two += ids[1:]
        return two

    def _numbers(self, ids: np.ndarray) -> np.ndarray:
        """Numbers of all runs of a line of words; -1 where a pair of words isn't known."""
        two, n = self._two(ids), len(self.index)
        if self.pairs is None:
            two = two[:-1]
            two *= n
            two += ids[2:]
            return two
        at = np.minimum(np.searchsorted(self.pairs, two), len(self.pairs) - 1)
        return np.where(self.pairs[at] == two, at * n, -n - 1)[:-1] + ids[2:]

    def shared(self, q: Asked) -> np.ndarray:
        """How many runs each text has in common with q; the last answer is kept, since a search asks for parts of it in turn."""
        if self._last[0] is not q:
            ids = np.fromiter((self.index.get(w, -1) for w in q.words), np.int64, len(q.words))
            known = (ids[2:] >= 0) & (ids[1:-1] >= 0) & (ids[:-2] >= 0)
            run = np.unique(self._numbers(ids)[known]) if known.any() else np.zeros(0, np.int64)
            at = np.searchsorted(self.codes, run)
            at = at[self.codes[np.minimum(at, len(self.codes) - 1)] == run] if len(self.codes) else at[:0]
            lo, n = self.starts[at], self.starts[at + 1] - self.starts[at]
            held = self.texts[np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum())]
            self._last = q, np.bincount(held, minlength=len(self.objs))
        return self._last[1]


def jaccard(q: Asked, store: Runs, rows: np.ndarray) -> np.ndarray:
    both = store.shared(q)[rows]
    either = q.n + store.sizes[rows] - both
    return np.where(either > 0, 1 - both / np.maximum(either, 1), 0.0)
