"""Removal of passages that already occur in a document with a smaller id.

A byte goes if a window of WINDOW bytes that covers it also starts in a document with a smaller doc_id. Windows are
judged on the input. Texts are UTF-8 bytes; windows never cross documents.

A suffix array of everything would be several times the input, so only windows that can have a partner are sorted:

1. Texts are dealt into blocks. In each window the GRAM bytes with the least hash are its anchor; equal windows have equal
   anchors at the same place. Runs of windows with one anchor form a stretch. Blocks send each different anchor once (32 bits
   beside its bucket, and in how many documents it occurs) and learn which occur in two documents or more.
2. Blocks send each different stretch of such an anchor once, with the smallest doc_id that has it. Stretches of one
   anchor meet in a bucket; there their suffixes are sorted (``suffix_sort``), and windows that are equal get the smallest
   doc_id of all. Windows of anchors in more than HOT documents go each by a hash of its own instead, so a frequent line
   whose surroundings differ doesn't gather in one bucket.
3. Blocks learn the smallest doc_id of each window that has one, and cut.

All messages hold an entry for each block and content, never for each copy, so a passage in a third of the documents is an ordinary
entry. The blocks' texts are shuffled once; the three passes read the same exchange.

Edge cases: a null or empty text is zero bytes; a null doc_id counts as larger than any other, and such rows don't
remove from each other; rows of one doc_id don't remove from each other either; an empty table gives an empty
result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U, flat_bytes, mix64, need, release
from .suffix_sort import equal_windows

WINDOW = 50
GRAM = 25
HOT = 400
BLOCK_BYTES = 8 << 20
#: Different anchors that meet in a bucket of the first step, about.
BUCKET_ANCHORS = 2_000_000
LAST = np.iinfo(np.int64).max
_CHUNK = 1 << 18
_TABLE = mix64(np.arange(1, 257, dtype=U) * U(0x9E3779B97F4A7C15))
_M = 0xD1342543DE82EF95


def _grams(b: np.ndarray) -> np.ndarray:
    """Hash of the GRAM bytes from each position: powers of two first, then 16 + 8 + 1."""
    power = {n: U(pow(_M, n, 1 << 64)) for n in (1, 2, 4, 8)}
    one = _TABLE[b]
    h, n = one, 1
    eight = None
    while n < 16:
        h = h[:-n] * power[n] + h[n:]
        n *= 2
        if n == 8:
            eight = h
    m = len(b) - GRAM + 1
    return mix64((h[:m] * power[8] + eight[16 : 16 + m]) * power[1] + one[24 : 24 + m])


def _least(g: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` neighbours."""
    m, n = g, 1
    while n * 2 <= width:
        m = np.minimum(m[:-n], m[n:])
        n *= 2
    rest = width - n
    return np.minimum(m[:-rest], m[rest:]) if rest else m


def _window_keys(g: np.ndarray, at: np.ndarray) -> np.ndarray:
    return mix64(g[at] * U(0x9E3779B97F4A7C15) + g[at + WINDOW - GRAM])


class Block:
    """Stretches of the texts of a block: document, first window, number of windows, anchor hash, content key."""

    def __init__(self, table: pa.Table, hot_windows: np.ndarray | None = None):
        self.data, self.off = flat_bytes(table.column("data"))
        ids = table.column("doc_id").fill_null(LAST)
        self.ids = np.asarray(ids.combine_chunks() if isinstance(ids, pa.ChunkedArray) else ids).astype(np.int64)
        parts, found = [], []
        off, d, n = self.off, 0, len(self.ids)
        bits = None
        if hot_windows is not None and len(hot_windows):
            bits = np.zeros(1 << 20, bool)
            bits[(hot_windows & U((1 << 20) - 1)).astype(np.int64)] = True
        while d < n:
            e = max(d + 1, int(np.searchsorted(off, off[d] + _CHUNK, "right")) - 1)
            lo, hi = int(off[d]), int(off[e])
            if hi - lo >= WINDOW:
                g = _grams(self.data[lo:hi])
                m = _least(g, WINDOW - GRAM + 1)
                change = np.zeros(len(m) + 1, np.int32)  # windows that run over the end of a text
                ends = off[d + 1 : e + 1] - lo
                np.add.at(change, np.minimum(np.maximum(ends - WINDOW + 1, off[d:e] - lo), len(m)), 1)
                np.add.at(change, np.minimum(ends, len(m)), -1)
                whole = np.cumsum(change[:-1]) == 0
                fresh = np.ones(len(m), bool)
                fresh[1:] = (m[1:] != m[:-1]) | (g[: len(m) - 1] == m[:-1]) | (whole[1:] != whole[:-1])
                heads = np.flatnonzero(fresh)
                count = np.diff(np.append(heads, len(m)))
                keep = whole[heads]
                heads, count = heads[keep], count[keep]
                key = mix64(_window_keys(g, heads) * U(0xC2B2AE3D27D4EB4F) + _window_keys(g, heads + count - 1) + count.astype(U))
                parts.append((heads + lo, count, m[heads], key))
                if bits is not None:
                    every = np.flatnonzero(whole)
                    w = _window_keys(g, every)
                    maybe = bits[(w & U((1 << 20) - 1)).astype(np.int64)]
                    found.append((every[maybe] + lo, w[maybe]))
            d = e
        cat = lambda p, i, t: np.concatenate([x[i] for x in p]) if p else np.zeros(0, t)
        self.at, self.count = cat(parts, 0, np.int64), cat(parts, 1, np.int64)
        self.anchor, self.key = cat(parts, 2, U), cat(parts, 3, U)
        self.doc = np.searchsorted(off, self.at, "right") - 1
        self.maybe, self.maybe_key = cat(found, 0, np.int64), cat(found, 1, U)


def _runs(sorted_keys: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate([[True], sorted_keys[1:] != sorted_keys[:-1]])) if len(sorted_keys) else np.zeros(0, np.int64)


def _by_bucket(bucket: np.ndarray):
    """(bucket, indices) in the order given inside each."""
    order = np.argsort(bucket, kind="stable")
    heads = _runs(bucket[order])
    for lo, hi in zip(heads, np.append(heads[1:], len(order)), strict=True):
        yield int(bucket[order[lo]]), order[lo:hi]


def _blob(column, kind) -> np.ndarray:
    return np.frombuffer(column.as_py(), kind)


def _least_by_key(key: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(a row of each key with its smallest id, that id, whether another id has it too); keys ascending."""
    order = np.lexsort((ids, key))
    heads = _runs(key[order])
    last = np.append(heads[1:], len(order)) - 1
    return order[heads], ids[order[heads]], ids[order[last]] != ids[order[heads]] if len(heads) else np.zeros(0, bool)


def _cut_documents(docs: DataFrame, keep_text: bool) -> DataFrame:
    spark = docs.sparkSession
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    n_blocks = max(least, math.ceil(total / BLOCK_BYTES))
    wanted = total * 2 / (WINDOW - GRAM + 2) / BUCKET_ANCHORS
    n_buckets, n_suffix = max(least, math.ceil(wanted)), max(least, math.ceil(4 * wanted))
    extra = ["lang", "source"] if keep_text else []
    base = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("data"), *extra, F.pmod(F.xxhash64("doc_id"), F.lit(n_blocks)).cast("int").alias("block"))
    base = base.repartition("block")

    def send_anchors(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        release()
        b = Block(group)
        order = np.argsort(b.anchor, kind="stable")
        h, doc = b.anchor[order], b.ids[b.doc[order]]
        heads = _runs(h)
        new_doc = np.ones(len(h), np.int64)
        new_doc[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
        docs_of = np.minimum(np.add.reduceat(new_doc, heads), 255).astype(np.uint8) if len(heads) else np.zeros(0, np.uint8)
        h = h[heads]
        rows = [(k, h[i], docs_of[i]) for k, i in _by_bucket((h % U(n_buckets)).astype(np.int64))]
        return pa.table({
            "bucket": pa.array([k for k, _, _ in rows], pa.int32()), "block": pa.array([key[0].as_py()] * len(rows), pa.int32()),
            "keys": pa.array([(x >> U(32)).astype("<u4").tobytes() for _, x, _ in rows], pa.binary()), "docs": pa.array([x.tobytes() for _, _, x in rows], pa.binary()),
        })

    def shared_anchors(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        keys = [_blob(x, "<u4") for x in group.column("keys")]
        flat = np.concatenate(keys)
        n = np.concatenate([_blob(x, np.uint8) for x in group.column("docs")]).astype(np.int64)
        order = np.argsort(flat, kind="stable")
        heads = _runs(flat[order])
        sums = np.add.reduceat(n[order], heads)
        of = np.empty(len(flat), np.int64)
        of[order] = np.repeat(sums, np.diff(np.append(heads, len(flat))))
        state = (of > 1).astype(np.uint8) + (of > HOT)
        ends = np.cumsum([len(x) for x in keys])
        out = []
        for block, x, s in zip(group.column("block").to_pylist(), keys, np.split(state, ends[:-1]), strict=True):
            if s.any():
                out.append((block, x[s > 0].tobytes(), s[s > 0].tobytes()))
        return pa.table({"block": pa.array([o[0] for o in out], pa.int32()), "bucket": pa.array([key[0].as_py()] * len(out), pa.int32()), "keys": pa.array([o[1] for o in out], pa.binary()), "state": pa.array([o[2] for o in out], pa.binary())})

    def send_stretches(group: pa.Table, told: pa.Table) -> pa.Table:
        out = []
        if group.num_rows and told.num_rows:
            release()
            b = Block(group)
            known = np.concatenate([_blob(x, "<u4").astype(U) | U(k) << U(32) for k, x in zip(told.column("bucket").to_pylist(), told.column("keys"), strict=True)])
            state = np.concatenate([_blob(x, np.uint8) for x in told.column("state")])
            order = np.argsort(known)
            known, state = known[order], state[order]
            mine = (b.anchor % U(n_buckets)) << U(32) | b.anchor >> U(32)
            at = np.minimum(np.searchsorted(known, mine), len(known) - 1)
            of = np.where(known[at] == mine, state[at], 0)
            block = group.column("block")[0].as_py()

            def add(key, at_, count, anchor, doc, kind):
                row, least_id, more = _least_by_key(key, b.ids[doc])
                for k, i in _by_bucket((mix64(anchor[row]) % U(n_suffix)).astype(np.int64)):
                    r = row[i]
                    size = count[r] + WINDOW - 1
                    ends = np.cumsum(size)
                    index = np.repeat(at_[r] - (ends - size), size) + np.arange(int(ends[-1]))
                    out.append((k, block, kind, key[r].tobytes(), least_id[i].tobytes(), (count[r] | more[i] * 128).astype(np.uint8).tobytes(), pa.compress(b.data[index].tobytes(), codec="zstd", asbytes=True)))

            cool = np.flatnonzero(of == 1)
            if len(cool):
                add(b.key[cool], b.at[cool], b.count[cool], b.anchor[cool], b.doc[cool], 0)
            hot = np.flatnonzero(of == 2)
            if len(hot):
                n = b.count[hot]
                place = np.repeat(b.at[hot] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
                doc = np.repeat(b.doc[hot], n)
                # a window's own hash, the same one that Block gives
                w = np.empty(len(place), U)
                for lo in range(0, len(place), _CHUNK):
                    p = place[lo : lo + _CHUNK]
                    w[lo : lo + _CHUNK] = _hash_windows(b.data, p)
                add(w, place, np.ones(len(place), np.int64), w, doc, 1)
        names = ["bucket", "block", "kind", "keys", "ids", "counts", "data"]
        kinds = [pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.binary()]
        return pa.table([pa.array([o[i] for o in out], t) for i, t in enumerate(kinds)], names=names)

    def least_ids(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        release()
        sent_key = [_blob(x, U) for x in group.column("keys")]
        flat_key = np.concatenate(sent_key)
        ids = np.concatenate([_blob(x, np.int64) for x in group.column("ids")])
        flags = np.concatenate([_blob(x, np.uint8) for x in group.column("counts")])
        count, more = (flags & 127).astype(np.int64), flags > 127
        size = count + WINDOW - 1
        ends_sent = np.cumsum([len(x) for x in sent_key])
        sizes = np.add.reduceat(size, ends_sent - [len(x) for x in sent_key])
        data = np.concatenate([np.frombuffer(pa.decompress(x.as_py(), int(n), "zstd"), np.uint8) for x, n in zip(group.column("data"), sizes, strict=True)])
        at = np.cumsum(size) - size
        # each content once, with the smallest id of all blocks
        row, low, _ = _least_by_key(flat_key, ids)
        s = size[row]
        ends = np.cumsum(s)
        text = data[np.repeat(at[row] - (ends - s), s) + np.arange(int(ends[-1]))]
        n = count[row]
        first = np.cumsum(n) - n
        within = np.arange(int(n.sum())) - np.repeat(first, n)
        starts = np.repeat(ends - s, n) + within
        window = equal_windows(text, starts, WINDOW)
        best = np.full(int(window.max()) + 1, LAST)
        np.minimum.at(best, window, np.repeat(low, n))
        got = best[window]
        # a content's windows as runs of one id
        run = np.flatnonzero((within == 0) | np.concatenate([[True], got[1:] != got[:-1]]))
        run_len = np.diff(np.append(run, len(got)))
        run_of = np.searchsorted(run, np.append(first, len(got)))  # first run of each content
        of_row = np.searchsorted(flat_key[row], flat_key)
        smaller = np.minimum.reduceat(got, first)[of_row] < ids
        say = smaller | more
        out = []
        for block, kind, i in zip(group.column("block").to_pylist(), group.column("kind").to_pylist(), np.split(np.arange(len(flat_key)), ends_sent[:-1]), strict=True):
            i = i[say[i]]
            if len(i):
                c = of_row[i]
                k = run_of[c + 1] - run_of[c]
                r = np.repeat(run_of[c] - (np.cumsum(k) - k), k) + np.arange(int(k.sum()))
                out.append((block, kind, flat_key[i].tobytes(), k.astype(np.uint8).tobytes(), run_len[r].astype(np.uint8).tobytes(), got[run[r]].tobytes()))
        names = ["block", "kind", "keys", "runs", "lengths", "ids"]
        kinds = [pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.binary()]
        return pa.table([pa.array([o[i] for o in out], t) for i, t in enumerate(kinds)], names=names)

    def cut(group: pa.Table, told: pa.Table) -> pa.Table:
        kinds = np.array(told.column("kind").to_pylist(), np.int64)
        pick = lambda name, kind, t: np.concatenate([_blob(x, t) for x, k in zip(told.column(name), kinds, strict=True) if k == kind] or [np.zeros(0, t)])
        hot = pick("keys", 1, U)
        release()
        b = Block(group, hot)
        change = np.zeros(len(b.data) + 1, np.int32)

        def remove(at, doc, key, kind):
            keys, k, length, ids = pick("keys", kind, U), pick("runs", kind, np.uint8).astype(np.int64), pick("lengths", kind, np.uint8).astype(np.int64), pick("ids", kind, np.int64)
            if not len(keys) or not len(key):
                return
            order = np.argsort(keys)
            hit = np.minimum(np.searchsorted(keys[order], key), len(keys) - 1)
            ok = keys[order[hit]] == key
            at, doc, entry = at[ok], doc[ok], order[hit[ok]]
            first = np.cumsum(k) - k
            begin = np.cumsum(length) - length  # windows before each run, of all entries
            n = k[entry]
            if not len(n):
                return
            run = np.repeat(first[entry] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            offset = begin[run] - np.repeat(begin[first[entry]], n)
            lo = np.repeat(at, n) + offset
            go = ids[run] < np.repeat(b.ids[doc], n)
            lo, hi = lo[go], (lo + length[run] - 1 + WINDOW)[go]
            np.add.at(change, lo, 1)
            np.add.at(change, hi, -1)

        remove(b.at, b.doc, b.key, 0)
        if len(hot):
            remove(b.maybe, np.searchsorted(b.off, b.maybe, "right") - 1, b.maybe_key, 1)
        gone = np.cumsum(change[:-1]) > 0
        total_gone = np.concatenate([[0], np.cumsum(gone)])
        size = np.diff(b.off)
        removed = total_gone[b.off[1:]] - total_gone[b.off[:-1]]
        begins = gone.copy()
        begins[1:] &= ~gone[:-1]
        inner = b.off[:-1][(size > 0)]
        begins[inner] = gone[inner]  # a run ends with its document
        total_begins = np.concatenate([[0], np.cumsum(begins)])
        spans = total_begins[b.off[1:]] - total_begins[b.off[:-1]]
        left = b.data[~gone]
        at = b.off - total_gone[b.off]
        view = memoryview(left)
        pieces = [view[lo:hi] for lo, hi in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
        columns = {"doc_id": group.column("doc_id"), "n_bytes": pa.array(size), "n_removed": pa.array(removed), "n_spans": pa.array(spans), "kept_sha256": pa.array([hashlib.sha256(p).hexdigest() for p in pieces], pa.string())}
        if keep_text:
            columns |= {c: group.column(c) for c in extra} | {"text": pa.array([bytes(p).decode("utf-8", "ignore") for p in pieces], pa.string())}
        return pa.table(columns)

    anchors = base.groupBy("block").applyInArrow(send_anchors, "bucket int, block int, keys binary, docs binary")
    shared = anchors.groupBy("bucket").applyInArrow(shared_anchors, "block int, bucket int, keys binary, state binary")
    stretches = base.groupBy("block").cogroup(shared.groupBy("block")).applyInArrow(send_stretches, "bucket int, block int, kind int, keys binary, ids binary, counts binary, data binary")
    answers = stretches.groupBy("bucket").applyInArrow(least_ids, "block int, kind int, keys binary, runs binary, lengths binary, ids binary")
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", lang string, source string, text string" if keep_text else "")
    return base.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(cut, schema)


def _hash_windows(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Keys of single windows, as ``Block`` computes them for all."""
    b = data[at[:, None] + np.arange(WINDOW)[None, :]]
    out = []
    for lo in (0, WINDOW - GRAM):
        h = np.zeros(len(at), U)
        for j in range(lo, lo + GRAM):
            h = h * U(_M) + _TABLE[b[:, j]]
        out.append(mix64(h))
    return mix64(out[0] * U(0x9E3779B97F4A7C15) + out[1])


def remove_repeats(docs: DataFrame) -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` for each row."""
    return _cut_documents(need(docs, doc_id="long", text="string"), keep_text=False)


def deduplicated(docs: DataFrame) -> DataFrame:
    """The documents with what is left of their texts; bytes of a character that was cut through are dropped. n_chars counts anew."""
    out = _cut_documents(need(docs, doc_id="long", text="string", lang="string", source="string"), keep_text=True)
    out = out.withColumn("n_chars", F.length("text").cast("long"))
    return out.select(*[c for c in ("doc_id", "text", "lang", "source", "n_chars") if c in docs.columns])
