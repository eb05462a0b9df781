"""Token ids in binary files: canonical length-limited Huffman codes of the ids, in blocks that decode on their own.

Layout of a written corpus (a folder in a store that Spark reaches):

* ``tokens``: one row for each document with its ids, and one for each task with its counts; removed at the end.
* ``codebook``: one row: vocabulary size, code length limit, and one length byte for each id. Codes are canonical
  (shorter first, then by id), so lengths suffice.
* ``blocks``: one row for each block of whole documents in ascending doc_id order: part, place in the part, ids before
  it in the part, its documents' ids and lengths, bit offsets of every STRIDE-th id, and the bits.

Counts are global: one row for each id of the vocabulary reaches the driver, which builds the code by package-merge.
Decoding is table-driven; all checkpoints of a block advance together, one id a step.

Edge cases: a null or empty text has the end id alone; a null doc_id sorts first; rows of one doc_id are ordered by their
ids; an empty table gives an empty corpus; extra columns are ignored.
"""

from __future__ import annotations

import os
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import flat_bytes, need, release, scratch
from .word_memo import WordMemo, slices

LIMIT = 18
BLOCK = 1 << 17
STRIDE = 64
END = 0
#: Characters with the White_Space property and the four ASCII separators.
_WHITE = "\\x09-\\x0d\\x1c-\\x20\\x{85}\\x{a0}\\x{1680}\\x{2000}-\\x{200a}\\x{2028}\\x{2029}\\x{202f}\\x{205f}\\x{3000}"
_ODD = f" [{_WHITE}]|[{_WHITE}] "
#: Bytes by kind: letters (ASCII, and the leads of U+00C0 to U+024F), others that are safe, and bytes that keep a word whole.
_LETTER, _LEAD, _UNSAFE = (np.zeros(256, bool) for _ in range(3))
for _c in range(256):
    _LEAD[_c] = 0xC3 <= _c <= 0xC9
    _LETTER[_c] = _c < 128 and chr(_c).isalpha() or _LEAD[_c]
    _UNSAFE[_c] = _c < 32 and _c != 10 or _c in (39, 127) or _c >= 0xC0 and not _LEAD[_c]
_GROUP = 200


class Encoder(WordMemo):
    """Ids of whole texts by a tokenizers file. Texts are cut where a byte-level pre-tokenizer always cuts, and a piece that
    was seen is not encoded again. Texts with a space beside other white space go whole."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.size = self.tokenizer.get_vocab_size(with_added_tokens=True)
        super().__init__(self.size)

        self.line = self.tokenizer.encode("\n", add_special_tokens=False).ids

    def fresh(self, pieces: list[str]) -> list[bytes]:
        """Runs of letters go in groups, one a line: a line feed is always a token of its own beside them."""
        plain = [i for i, p in enumerate(pieces) if p[1:].isalpha() and (p[0] == " " or p[0].isalpha())] if len(self.line) == 1 else []
        out: list = [None] * len(pieces)
        groups = [plain[i : i + _GROUP] for i in range(0, len(plain), _GROUP)]
        for group, e in zip(groups, self.tokenizer.encode_batch_fast(["\n".join([pieces[i] for i in g]) for g in groups], add_special_tokens=False), strict=True):
            ids = np.array(e.ids, self.kind)
            ends = np.append(np.flatnonzero(ids == self.line[0]), len(ids)) * self.kind.itemsize
            blob, lo = ids.tobytes(), 0
            for i, hi in zip(group, ends.tolist(), strict=True):
                out[i] = blob[lo:hi]
                lo = hi + self.kind.itemsize
        rest = [i for i, o in enumerate(out) if o is None]
        for i, e in zip(rest, self.tokenizer.encode_batch_fast([pieces[i] for i in rest], add_special_tokens=False), strict=True):
            out[i] = array(self.code, e.ids).tobytes()
        return out

    def pieces(self, texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
        """(pieces, place of each text's first one) of texts without a space beside white space.

        A piece starts with a text, at a space, and between a run of letters and a run of the rest, where a byte-level
        pre-tokenizer always cuts. Words with an apostrophe, white space side by side, the start of a special token
        or anything outside ASCII and Latin letters stay whole.
        """
        data, off = flat_bytes(texts)
        n = len(data)
        if not n:
            return pa.array([], pa.large_string()), np.zeros(len(off), np.int64)
        letter, lead = _LETTER[data], _LEAD[data]
        letter[1:] |= lead[:-1]
        space = data == 32
        opens = space.copy()
        opens[off[:-1][np.diff(off) > 0]] = True
        unsafe = _UNSAFE[data]
        a, b = data[:-1], data[1:]
        unsafe[1:] |= (a == 10) & (b == 10) | (a == 60) & (b == 124)  # two line feeds, "<|"
        unsafe[1:] |= (a == 0xC3) & ((b == 0x97) | (b == 0xB7)) | (a == 0xC9) & (b >= 0x90)
        inner = np.zeros(n, bool)
        inner[1:] = (letter[1:] != letter[:-1]) & ~space[:-1]
        word = np.cumsum(opens, dtype=np.int32)
        whole = np.zeros(int(word[-1]) + 1, bool)
        whole[word[unsafe]] = True
        if whole.any():
            inner &= ~whole[word]
        starts = np.flatnonzero(opens | inner)
        bounds = np.append(starts, n)
        return pa.Array.from_buffers(pa.large_string(), len(starts), [None, pa.py_buffer(bounds.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(data))]), np.searchsorted(starts, off)

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets) with the end id after each text."""
        texts = texts.fill_null("").cast(pa.large_string())
        odd = np.asarray(pc.match_substring_regex(texts, _ODD)) if len(texts) else np.zeros(0, bool)
        gathered, text_ends = self.expand(*self.pieces(texts.filter(pa.array(~odd))))
        if not odd.any():
            out_at = np.concatenate([[0], np.cumsum(np.diff(text_ends) + 1)])
            out = np.full(int(out_at[-1]), END, self.kind)
            keep = np.ones(len(out), bool)
            keep[out_at[1:] - 1] = False
            out[keep] = gathered
            return out, out_at
        whole = iter(self.fresh(texts.filter(pa.array(odd)).to_pylist()))
        parts, sizes, j = [], [], 0
        end = np.array([END], self.kind)
        for o in odd.tolist():
            x = np.frombuffer(next(whole), self.kind) if o else gathered[text_ends[j] : text_ends[j + 1]]
            j += not o
            parts += [x, end]
            sizes.append(len(x) + 1)
        return np.concatenate(parts), np.concatenate([[0], np.cumsum(sizes)])


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One for each process; what it has seen serves later tasks too."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def code_lengths(counts: np.ndarray, limit: int = LIMIT) -> np.ndarray:
    """Length of each id's code, 0 for ids that don't occur: optimal among those of at most ``limit`` bits (package-merge)."""
    used = np.nonzero(counts)[0]
    out = np.zeros(len(counts), np.uint8)
    n = len(used)
    if n <= 1:
        out[used] = 1
        return out
    if n > 1 << limit:
        raise ValueError("more ids than codes of that length")
    order = used[np.argsort(counts[used], kind="stable")]
    leaf = counts[order].astype(np.float64)
    levels, row = [], leaf
    is_leaf = np.ones(n, bool)
    for _ in range(limit):
        levels.append(is_leaf)
        pairs = row[: len(row) // 2 * 2].reshape(-1, 2).sum(axis=1)
        both = np.concatenate([leaf, pairs])
        by = np.argsort(both, kind="stable")
        row, is_leaf = both[by], by < n
    take, length = 2 * n - 2, np.zeros(n, np.int64)
    for is_leaf in reversed(levels):
        leaves = int(is_leaf[:take].sum())
        length[:leaves] += 1
        take = 2 * (take - leaves)
    out[order] = length
    return out


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Code of each id: counted upwards over (length, id)."""
    codes = np.zeros(len(lengths), np.uint64)
    used = np.nonzero(lengths)[0]
    order = used[np.lexsort((used, lengths[used]))]
    size = lengths[order].astype(np.int64)
    top = int(size.max()) if len(size) else 0
    # as fractions of 2**top, each code takes 2**(top - length)
    step = np.left_shift(np.int64(1), top - size)
    codes[order] = ((np.cumsum(step) - step) >> (top - size)).astype(np.uint64)
    return codes


def pack(ids: np.ndarray, codes: np.ndarray, lengths: np.ndarray) -> tuple[bytes, np.ndarray]:
    """(bits, bit offsets of every STRIDE-th id)."""
    size = lengths[ids].astype(np.int64)
    ends = np.cumsum(size)
    at = ends - size
    word, off = at >> 5, (at & 31).astype(np.uint64)
    wide = codes[ids] << (np.uint64(64) - off - size.astype(np.uint64))
    n = int(ends[-1] + 31 >> 5) + 1 if len(ids) else 0
    # bits never overlap, so sums below 2**32 are exact in doubles
    out = np.bincount(word, (wide >> np.uint64(32)).astype(np.float64), n) + np.bincount(word + 1, (wide & np.uint64(0xFFFFFFFF)).astype(np.float64), n + 1)[:n] if n else np.zeros(0)
    return out.astype(np.uint32).astype(">u4").tobytes()[: int(ends[-1] + 7 >> 3) if len(ids) else 0], at[::STRIDE].astype("<u8")


class Decoder:
    def __init__(self, lengths: np.ndarray):
        self.top = max(1, int(lengths.max(initial=0)))
        used = np.nonzero(lengths)[0]
        codes = canonical(lengths)
        order = used[np.lexsort((used, lengths[used]))]
        span = np.left_shift(1, self.top - lengths[order].astype(np.int64))
        self.ids = np.zeros(1 << self.top, np.uint32)
        self.size = np.ones(1 << self.top, np.uint8)
        fill = np.repeat(np.arange(len(order)), span)
        first = int(codes[order[0]]) if len(order) else 0
        self.ids[first : first + len(fill)] = order[fill]
        self.size[first : first + len(fill)] = lengths[order][fill]

    def unpack(self, bits: bytes, at: np.ndarray, n: int, first: int = 0) -> np.ndarray:
        """ids first .. n - 1 of a block; first is a multiple of STRIDE: nothing before its checkpoint is read."""
        b = np.concatenate([np.frombuffer(bits, np.uint8), np.zeros(4, np.uint8)]).astype(np.uint32)
        w = b[:-3] << np.uint32(24) | b[1:-2] << np.uint32(16) | b[2:-1] << np.uint32(8) | b[3:]
        p = at[first // STRIDE :].astype(np.int64)
        out = np.zeros((len(p), STRIDE), np.uint32)
        last = len(w) - 1
        for i in range(STRIDE):
            peek = (w[np.minimum(p >> 3, last)] << (p & 7).astype(np.uint32)) >> np.uint32(32 - self.top)
            out[:, i] = self.ids[peek]
            p += self.size[peek]
        return out.ravel()[: n - first]


BLOCK_SCHEMA = "part int, block int, before long, n long, doc_ids array<long>, sizes binary, checkpoints binary, bits binary"


def write_corpus(docs: DataFrame, path: str, tokenizer: str, partitions: int | None = None) -> None:
    """Encodes ``doc_id, text`` into ``path``."""
    spark = docs.sparkSession

    enc = encoder(tokenizer)
    size, kind = enc.size, enc.kind
    shape = pa.schema([("doc_id", pa.int64()), ("ids", pa.binary()), ("counts", pa.binary())])

    def tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer)
        total = np.zeros(size, np.int64)
        for whole in batches:
            for b in slices(whole, "text"):
                ids, at = enc.encode(b.column("text"))
                wide = ids.dtype.itemsize
                blob = pa.Array.from_buffers(pa.large_binary(), b.num_rows, [None, pa.py_buffer((at * wide).astype(np.int64)), pa.py_buffer(np.ascontiguousarray(ids))])
                total += np.bincount(ids, minlength=size)
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), blob.cast(pa.binary()), pa.nulls(b.num_rows, pa.binary())], schema=shape)
            release()
        if total.any():  # the task's last row
            yield pa.RecordBatch.from_pylist([{"doc_id": None, "ids": None, "counts": total.astype("<i8").tobytes()}], schema=shape)

    schema = "doc_id long, ids binary, counts binary"
    need(docs, doc_id="long", text="string").mapInArrow(tokens, schema).write.option("compression", "zstd").parquet(f"{path}/tokens")
    written = spark.read.schema(schema).parquet(f"{path}/tokens")
    found = written.where("ids is not null").select("doc_id", "ids")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size, np.int64)
        for b in batches:
            for x in b.column(0):
                total += np.frombuffer(x.as_py(), "<i8")
        at = np.nonzero(total)[0]
        yield pa.RecordBatch.from_pydict({"id": pa.array(at.astype(np.int32)), "n": pa.array(total[at])})

    counts = np.zeros(size, np.int64)
    tallies = written.where("counts is not null").select("counts").mapInArrow(count, "id int, n long")
    for r in tallies.groupBy("id").agg(F.sum("n").alias("n")).collect():  # at most the vocabulary
        counts[r["id"]] = r["n"]
    lengths = code_lengths(counts)
    spark.createDataFrame([(size, LIMIT, bytearray(lengths.tobytes()))], "vocabulary int, max_bits int, lengths binary").coalesce(1).write.parquet(f"{path}/codebook")
    sent = spark.sparkContext.broadcast(lengths)

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        lengths = sent.value
        codes = canonical(lengths)
        part, number, before = TaskContext.get().partitionId(), 0, 0
        doc_ids: list = []
        held: list[bytes] = []

        def done() -> pa.RecordBatch:
            nonlocal number, before, doc_ids, held
            sizes = np.array([len(x) // kind.itemsize for x in held], "<u8")
            ids = np.frombuffer(b"".join(held), kind)
            bits, at = pack(ids, codes, lengths)
            row = {"part": part, "block": number, "before": before, "n": len(ids), "doc_ids": doc_ids, "sizes": sizes.tobytes(), "checkpoints": at.tobytes(), "bits": bits}
            number, before, doc_ids, held = number + 1, before + len(ids), [], []
            return pa.RecordBatch.from_pylist([row], schema=schema)

        schema = pa.schema([("part", pa.int32()), ("block", pa.int32()), ("before", pa.int64()), ("n", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("sizes", pa.binary()), ("checkpoints", pa.binary()), ("bits", pa.binary())])
        have = 0
        for b in batches:
            for doc_id, x in zip(b.column("doc_id").to_pylist(), b.column("ids"), strict=True):
                x = x.as_py()
                doc_ids.append(doc_id)
                held.append(x)
                have += len(x) // kind.itemsize
                if have >= BLOCK:
                    yield done()
                    have = 0
        if held:
            yield done()
        release()

    partitions = partitions or max(found.rdd.getNumPartitions(), int(spark.conf.get("spark.sql.shuffle.partitions")))
    ordered = found.repartitionByRange(partitions, "doc_id").sortWithinPartitions("doc_id", "ids")
    ordered.mapInArrow(blocks, BLOCK_SCHEMA).write.option("compression", "none").parquet(f"{path}/blocks")
    _remove(spark, f"{path}/tokens")


def _remove(spark: SparkSession, path: str) -> None:
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


def read_corpus(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32`` (and ``ids array<int>``) of a written corpus; the crc is of little-endian unsigned 32-bit ids."""
    rows = spark.read.schema(BLOCK_SCHEMA).parquet(f"{path}/blocks")
    lengths = np.frombuffer(bytes(spark.read.parquet(f"{path}/codebook").first()["lengths"]), np.uint8)
    sent = spark.sparkContext.broadcast(lengths)

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(sent.value)
        for b in batches:
            for r in range(b.num_rows):
                part, before, n = (b.column(k)[r].as_py() for k in ("part", "before", "n"))
                sizes = np.frombuffer(b.column("sizes")[r].as_py(), "<u8").astype(np.int64)
                ids = decoder.unpack(b.column("bits")[r].as_py(), np.frombuffer(b.column("checkpoints")[r].as_py(), "<u8"), n).astype("<u4")
                at = np.concatenate([[0], np.cumsum(sizes)])
                view = memoryview(ids.tobytes())
                crc = [zlib.crc32(view[4 * lo : 4 * hi]) for lo, hi in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
                columns = [pa.array(np.full(len(sizes), part, np.int32)), b.column("doc_ids")[r].values, pa.array(before + at[:-1]), pa.array(sizes), pa.array(crc, pa.int64())]
                names = ["part", "doc_id", "place", "n_tokens", "ids_crc32"]
                if with_ids:
                    columns.append(pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(ids.astype(np.int32))))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names)
        release()

    # ids before each part: one row a part
    parts = rows.groupBy("part").agg(F.sum("n").alias("n"))
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.select(F.col("part").alias("_part"), F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("base"))
    out = rows.mapInArrow(decode, "part int, doc_id long, place long, n_tokens long, ids_crc32 long" + (", ids array<int>" if with_ids else ""))
    out = out.join(parts, F.col("part") == F.col("_part"))
    return out.select("doc_id", (F.col("base") + F.col("place")).alias("start"), "n_tokens", "ids_crc32", *["ids"] * with_ids)


def encode_and_read(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Writes the corpus to the shared folder and reads it back."""
    path = scratch(docs.sparkSession, "tokens")
    write_corpus(docs, path, tokenizer)
    return read_corpus(docs.sparkSession, path)
