"""Ids of words that were seen before aren't worked out again."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text that are taken at once, and words that a memo holds in each of its two generations.
PIECE = 4 << 20
MEMO = 250_000


def slices(batch: pa.RecordBatch, column: str, most: int = PIECE) -> Iterator[pa.RecordBatch]:
    """Runs of rows with about so many bytes in a column, one row at least."""
    size = np.asarray(pc.binary_length(batch.column(column)).fill_null(0)).astype(np.int64)
    ends, lo = np.cumsum(size), 0
    while lo < len(size):
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most, "right")))
        yield batch.slice(lo, hi - lo)
        lo = hi


class WordMemo:
    """Encodes texts that may be cut before every single space. Subclasses say how a piece is encoded."""

    def __init__(self, vocabulary: int):
        self.kind = np.dtype("<u2" if vocabulary <= 1 << 16 else "<u4")
        self.code = "H" if self.kind.itemsize == 2 else "I"
        self.memo: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def fresh(self, pieces: list[str]) -> list[bytes]:
        raise NotImplementedError

    def forget(self) -> None:
        self.memo, self.older = {}, {}

    def words(self, words: list[str]) -> list[bytes]:
        """Ids of different words: from this generation of the memo, from the one before it, or anew."""
        if len(self.memo) > MEMO:
            self.memo, self.older = {}, self.memo
        memo, older = self.memo, self.older
        out = list(map(memo.get, words))
        missing = []
        for i, known in enumerate(out):
            if known is None:
                word = words[i]
                if (known := older.get(word)) is None:
                    missing.append(i)
                else:
                    out[i] = memo[word] = known
        for lo in range(0, len(missing), 20_000):
            part = missing[lo : lo + 20_000]
            for i, ids in zip(part, self.fresh([words[i] for i in part]), strict=True):
                out[i] = memo[words[i]] = ids
        return out

    def expand(self, pieces, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets) of texts given as an Arrow array of pieces and the place of each text's first one."""
        flat = pieces.dictionary_encode()
        # joined by a character that no text has, one long string parts into its words faster than value by value
        bare = flat.dictionary.cast(pa.string())
        names = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(bare)], pa.int32()), bare), "\uffff")[0].as_py().split("\uffff") if len(bare) else []
        if len(names) != len(bare):
            names = bare.to_pylist()
        code = np.asarray(flat.indices)
        ids = self.words(names)
        size = np.fromiter(map(len, ids), np.int64, len(ids)) // self.kind.itemsize
        bank = np.frombuffer(b"".join(ids), self.kind)
        first = np.cumsum(size) - size
        length = size[code]
        ends = np.cumsum(length)
        if len(ends) and int(ends[-1]) < 1 << 31:  # half the memory
            index = np.repeat((first[code] - (ends - length)).astype(np.int32), length)
            index += np.arange(len(index), dtype=np.int32)
        else:
            index = np.repeat(first[code] - (ends - length), length)
            index += np.arange(len(index))
        return bank[index], np.concatenate([[0], ends])[at]

    def gather(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets) of texts whose words are the parts between single spaces."""
        if not len(texts):
            return np.zeros(0, self.kind), np.zeros(1, np.int64)
        split = pc.split_pattern(texts, " ")
        if isinstance(split, pa.ChunkedArray):
            split = split.combine_chunks()
        return self.expand(split.flatten(), np.asarray(split.offsets).astype(np.int64) - split.offsets[0].as_py())
