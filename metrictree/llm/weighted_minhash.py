"""Near-duplicate documents by consistent weighted sampling over TF-IDF word shingles.

A document is a weighted set: its shingles of SHINGLE words, each weighing tf * idf, idf = 1 + ln((1 + n) / (1 + df)) over the n different
texts. Document frequencies cover all of them and are kept for 2**IDF_BITS hashed features, a table of fixed size that is broadcast. Shingles
that share a feature add up, so that a rare shingle's idf stops at about 1 + ln(2**IDF_BITS / shingles a text) however large
the corpus is; frequent ones keep theirs. Each of BANDS * ROWS samples is drawn by improved consistent weighted sampling: two documents
agree on a sample with a probability that is their weighted Jaccard similarity. Documents that agree on all ROWS samples of
a band meet in a bucket, and pairs are verified.

A pair is linked if its Jaccard similarity is SIMILARITY or more, weighted by tf * idf or by tf alone. The second is for large groups of near
copies: their number makes the shared shingles frequent, so that a few words of difference would outweigh all that they share.
Such copies still meet, for what they draw from the shared shingles is the same.

Equal texts form a class first; one node for each class goes on. A bucket isn't turned into all its pairs:
in each of several rounds its nodes are compared with one hub, and what was found linked counts as one from then
on. What is still apart then is compared in cells: a bucket's nodes outside its largest group with all of the bucket's,
CHUNK of each side at a time, by matrix products on an executor. Cells return links that span what they join, never all pairs.

Edge cases: texts with fewer words than a shingle (null and empty ones too) link with equal texts only, and null is like empty; rows of one
doc_id and one text are one document; different texts of one doc_id are judged each on its own, and if they are near copies of each
other one of them stays; rows with a null doc_id are kept and link with nothing; an empty table gives an empty result; extra columns
are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import U, cut, discard, flat_bytes, mix64, need, release, written
from .graph import components, local_roots
from .word_memo import slices

SHINGLE = 5
SIMILARITY = 0.8
BANDS, ROWS = 10, 3
IDF_BITS = 20
HUB_ROUNDS = 3
#: Tasks that a group's nodes are dealt to when they get the group's name.
DEAL = 16
#: Documents on each side of a cell.
CHUNK = 512
_PIECE = 2 << 20
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
_TABLE = mix64(np.arange(7, 263, dtype=U) * U(0x9E3779B97F4A7C15))
_BASE = U(0xA0761D6478BD642F)
_M = U(0xE7037ED1A0B428DB)


def shingles(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(document, hash) of every shingle, in text order."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, U)
    ink = ~_SPACE[data]
    begin = ink.copy()
    begin[1:] &= ~ink[:-1]
    inner = off[:-1][np.diff(off) > 0]
    begin[inner] = ink[inner]
    first = np.flatnonzero(begin)
    if len(first) < SHINGLE:
        return np.zeros(0, np.int64), np.zeros(0, U)
    word = np.cumsum(begin, dtype=np.int32) - 1
    place = np.arange(n, dtype=np.int32) - first.astype(np.int32)[np.maximum(word, 0)]
    end = np.append(first[1:], n)
    power = np.cumprod(np.full(int((end - first).max()) + 1, _BASE, U))
    term = np.where(ink, _TABLE[data] * power[place], U(0))
    term[: first[0]] = 0
    h = mix64(np.add.reduceat(term, first))
    doc = np.searchsorted(off, first, "right") - 1
    m = len(h) - SHINGLE + 1
    s = h[:m].copy()
    for j in range(1, SHINGLE):
        s = s * _M + h[j : j + m]
    same = doc[:m] == doc[SHINGLE - 1 :]
    return doc[:m][same], mix64(s[same])


def weighted_sets(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, hash, tf) of the different shingles, ordered by document and hash."""
    doc, s = shingles(data, off)
    # documents are in order already: a stable sort by hash, then by document, of small numbers
    order = np.lexsort((s, doc))
    doc, s = doc[order], s[order]
    fresh = np.ones(len(s), bool)
    fresh[1:] = (s[1:] != s[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(fresh)
    return doc[at], s[at], np.diff(np.append(at, len(s)))


def _feature(s: np.ndarray) -> np.ndarray:
    return (s >> U(64 - IDF_BITS)).astype(np.int64)


def document_frequencies(docs: DataFrame) -> np.ndarray:
    """Documents that have each hashed feature; summed on the executors in chunks of the table."""
    width = 1 << 13

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << IDF_BITS, np.int64)
        for whole in batches:
            for b in slices(whole, "data", _PIECE):
                doc, s, _ = weighted_sets(*flat_bytes(b.column("data")))
                f = _feature(s)  # hashes ascend in a document, and so do their features
                fresh = np.ones(len(f), bool)
                fresh[1:] = (f[1:] != f[:-1]) | (doc[1:] != doc[:-1])
                total += np.bincount(f[fresh], minlength=len(total))
        for c in range(0, len(total), width):
            if total[c : c + width].any():
                yield pa.RecordBatch.from_pydict({"chunk": pa.array([c], pa.int32()), "n": pa.array([total[c : c + width].astype("<u4").tobytes()], pa.binary())})

    def added(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        total = sum(np.frombuffer(x.as_py(), "<u4").astype(np.int64) for x in group.column("n"))
        return pa.table({"chunk": pa.array([key[0].as_py()], pa.int32()), "n": pa.array([total.astype("<i8").tobytes()], pa.binary())})

    df = np.zeros(1 << IDF_BITS, np.int64)
    for r in docs.select("data").mapInArrow(count, "chunk int, n binary").groupBy("chunk").applyInArrow(added, "chunk int, n binary").collect():
        df[r["chunk"] : r["chunk"] + width] = np.frombuffer(bytes(r["n"]), "<i8")
    return df


def _gamma_tables() -> tuple[np.ndarray, np.ndarray]:
    """Quantiles of Gamma(2, 1) for 16 bits, and their logarithms."""
    x = np.linspace(0, 30, 1 << 20)
    q = np.interp((np.arange(1 << 16) + 0.5) / (1 << 16), 1 - (1 + x) * np.exp(-x), x)
    return q.astype(np.float32), np.log(q).astype(np.float32)


def samples(doc: np.ndarray, s: np.ndarray, weight: np.ndarray, n_samples: int) -> tuple[np.ndarray, np.ndarray]:
    """(documents with a shingle, (n_samples, documents) sampled hashes of shingle and quantised weight)."""
    gamma, log_gamma = _gamma_tables_cached()
    heads = np.flatnonzero(np.concatenate([[True], doc[1:] != doc[:-1]])) if len(doc) else np.zeros(0, np.int64)
    n = np.diff(np.append(heads, len(doc)))
    out = np.empty((n_samples, len(heads)), U)
    lw = np.log(weight).astype(np.float32)
    for k in range(n_samples):
        x = (s ^ U((k + 1) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF)) * U(0xBF58476D1CE4E5B9)
        x ^= x >> U(31)
        x *= U(0x94D049BB133111EB)
        x ^= x >> U(30)
        r = gamma[(x >> U(48)).astype(np.int64)]
        beta = (x & U(0xFFFFFF)).astype(np.float32) * np.float32(2**-24)
        t = np.floor(lw / r + beta)
        a = log_gamma[((x >> U(32)) & U(0xFFFF)).astype(np.int64)] - r * (t - beta) - r
        best = np.minimum.reduceat(a, heads)
        hits = np.flatnonzero(a == np.repeat(best, n))
        pick = hits[np.searchsorted(hits, heads)]
        out[k] = mix64(s[pick] + t[pick].astype(np.int64).astype(U) * U(0xD6E8FEB86659FD93) + U(k))
    return doc[heads], out


_CACHED: list = []


def _gamma_tables_cached():
    if not _CACHED:
        _CACHED.append(_gamma_tables())
    return _CACHED[0]


def idf_table(df: np.ndarray, n_docs: int) -> np.ndarray:
    return (1 + np.log((1 + n_docs) / (1 + np.minimum(df, n_docs)))).astype(np.float32)


def signatures(docs: DataFrame, idf, n_samples: int) -> DataFrame:
    """``node, samples array<long>`` (empty without shingles)."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = idf.value
        for whole in batches:
            for b in slices(whole, "data", _PIECE):
                data, off = flat_bytes(b.column("data"))
                doc, s, tf = weighted_sets(data, off)
                has, found = samples(doc, s, tf * table[_feature(s)], n_samples)
                size = np.zeros(b.num_rows + 1, np.int32)
                size[has + 1] = n_samples
                values = pa.array(np.ascontiguousarray(found.T).ravel().view(np.int64))
                lists = pa.ListArray.from_arrays(pa.array(np.cumsum(size, dtype=np.int32)), values)
                yield pa.RecordBatch.from_arrays([b.column("node"), lists], ["node", "samples"])
            release()

    return docs.mapInArrow(sign, "node long, samples array<long>")


def similarities(left: tuple, right: tuple, table: np.ndarray) -> float:
    """Jaccard of two (hash, tf) sets with ascending hashes: the larger of those weighted by tf * idf and by tf."""
    s = np.concatenate([left[0], right[0]])
    w = np.concatenate([left[1], right[1]]).astype(float)
    order = np.argsort(s, kind="stable")
    s, w = s[order], w[order]
    idf = table[_feature(s)].astype(float)
    twin = np.flatnonzero(s[1:] == s[:-1])
    low = np.minimum(w[twin], w[twin + 1])
    found = 0.0
    for shared, total in ((float((low * idf[twin]).sum()), float((w * idf).sum())), (float(low.sum()), float(w.sum()))):
        if total > 0:
            found = max(found, shared / (total - shared))
    return found


def _verify(pairs: DataFrame, texts: DataFrame, idf) -> DataFrame:
    """The pairs ``a, b`` whose similarity is SIMILARITY or more."""

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, last = idf.value, (None, None)

        def sets(column) -> list[tuple]:
            doc, s, tf = weighted_sets(*flat_bytes(column))
            at = np.searchsorted(doc, np.arange(len(column) + 1))
            return [(s[lo:hi], tf[lo:hi]) for lo, hi in zip(at, at[1:], strict=False)]

        for whole in batches:
            for b in slices(whole, "one", _PIECE):
                hubs: list = []
                for key, text in zip(b.column("b").to_pylist(), b.column("two"), strict=True):
                    if key != last[0]:
                        last = (key, sets(pa.array([text.as_py()], pa.binary()))[0])
                    hubs.append(last[1])
                ok = [similarities(x, y, table) >= SIMILARITY for x, y in zip(sets(b.column("one")), hubs, strict=True)]
                yield b.select(["a", "b"]).filter(pa.array(ok, pa.bool_()))
            release()

    one = texts.select(F.col("node").alias("_a"), F.col("data").alias("one"))
    two = texts.select(F.col("node").alias("_b"), F.col("data").alias("two"))
    joined = pairs.join(one, F.col("a") == F.col("_a")).join(two, F.col("b") == F.col("_b")).select("a", "b", "one", "two")
    return joined.mapInArrow(check, "a long, b long")


def _hub_pairs(members: DataFrame, turn: int) -> DataFrame:
    """Each document of a bucket with the bucket's hub of this round, unless they are linked."""
    order = F.xxhash64(F.lit(turn), "node")
    hubs = members.groupBy("key").agg(F.min_by("node", order).alias("hub"), F.min_by("root", order).alias("hub_root"))
    hubs = cut(hubs).withColumnRenamed("key", "_k")
    return members.join(hubs, F.col("key") == F.col("_k")).where("root != hub_root").select(F.col("node").alias("a"), F.col("hub").alias("b")).distinct()


def cell_similarities(left: list[tuple], right: list[tuple], table: np.ndarray) -> np.ndarray:
    """``similarities`` of every set of (hash, tf) on the left with every one on the right.

    The smaller of two counts is the number of levels k for which both have k occurrences or more, so sums of minima are inner
    products over (shingle, level); only those that occur on both sides matter.
    """

    def unary(sets):
        n = np.array([len(s) for s, _ in sets])
        s, tf = np.concatenate([s for s, _ in sets]), np.concatenate([t for _, t in sets]).astype(np.int64)
        row = np.repeat(np.arange(len(sets)), n)
        size = [np.bincount(row, x, len(sets)) for x in (tf * table[_feature(s)].astype(float), tf)]
        level = np.arange(int(tf.sum())) - np.repeat(np.cumsum(tf) - tf, tf)
        s = np.repeat(s, tf)
        return np.repeat(row, tf), s, mix64(s + level.astype(U) * U(0xD6E8FEB86659FD93)), size

    r1, s1, f1, w1 = unary(left)
    r2, s2, f2, w2 = unary(right)
    shared = np.intersect1d(f1, f2)
    low = np.zeros((2, len(left), len(right)))
    for lo in range(0, len(shared), 2048):
        part = shared[lo : lo + 2048]
        weight = np.zeros(len(part))
        sides = []
        for r, s, f, n in ((r1, s1, f1, len(left)), (r2, s2, f2, len(right))):
            at = np.minimum(np.searchsorted(part, f), len(part) - 1)
            hit = part[at] == f
            m = np.zeros((n, len(part)))
            m[r[hit], at[hit]] = 1.0
            weight[at[hit]] = table[_feature(s[hit])]
            sides.append(m)
        low[0] += (sides[0] * weight) @ sides[1].T
        low[1] += sides[0] @ sides[1].T
    found = np.zeros((len(left), len(right)))
    for shared_, one, two in zip(low, w1, w2, strict=True):
        total = one[:, None] + two[None, :] - shared_
        found = np.maximum(found, np.divide(shared_, total, out=np.zeros_like(shared_), where=total > 0))
    return found


def _cells(members: DataFrame, texts: DataFrame, idf) -> DataFrame:
    """Links ``a, b`` that join all documents of each bucket that are similar enough and not linked yet."""
    sizes = members.groupBy("key", "root").agg(F.count("*").alias("c"))
    sizes = sizes.groupBy("key").agg(F.max_by("root", F.struct("c", "root")).alias("major"), F.sum("c").alias("n"), F.max("c").alias("most"))
    chunks = lambda c: F.ceil(c / CHUNK).cast("int")
    sizes = cut(sizes.select(F.col("key").alias("_k"), "major", chunks(F.col("n")).alias("k_all"), chunks(F.col("n") - F.col("most")).alias("k_minor")))
    m = members.select("key", "node", "root").join(sizes, F.col("key") == F.col("_k")).drop("_k")
    place = F.pmod(F.xxhash64(F.lit(3), "node"), F.lit(1 << 30))
    upto = lambda c: F.sequence(F.lit(0), F.col(c) - 1)
    right = m.select("key", "node", "root", F.lit(False).alias("minor"), F.explode(upto("k_minor")).alias("i"), (place % F.col("k_all")).cast("int").alias("j"))
    minor = m.where("root != major")
    left = minor.select("key", "node", "root", F.lit(True).alias("minor"), (place % F.col("k_minor")).cast("int").alias("i"), F.explode(upto("k_all")).alias("j"))
    rows = right.unionByName(left).join(texts.withColumnRenamed("node", "_n"), F.col("node") == F.col("_n")).drop("_n")

    def compare(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        release()
        sets = []
        for b in group.select(["data"]).combine_chunks().to_batches():
            for part in slices(b, "data", _PIECE // 2):  # a cell may hold long texts
                doc, s, tf = weighted_sets(*flat_bytes(part.column(0)))
                at = np.searchsorted(doc, np.arange(part.num_rows + 1))
                sets += [(s[lo:hi].copy(), tf[lo:hi].copy()) for lo, hi in zip(at, at[1:], strict=False)]
        node, root = np.asarray(group.column("node")), np.asarray(group.column("root"))
        minor = np.asarray(group.column("minor"))
        one, two = np.flatnonzero(minor), np.flatnonzero(~minor)
        if not len(one) or not len(two):
            return pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64())})
        ok = (cell_similarities([sets[i] for i in one], [sets[i] for i in two], idf.value) >= SIMILARITY) & (root[one][:, None] != root[two][None, :])
        x, y = np.nonzero(ok)
        x, y = one[x], two[y]
        # a spanning set: links between the groups that are joined
        names, group_of = np.unique(root, return_inverse=True)
        joined = local_roots(len(names), group_of[x], group_of[y])
        pick, linked = [], np.arange(len(names))
        for p, q in zip(x.tolist(), y.tolist(), strict=True):
            a, b = linked[group_of[p]], linked[group_of[q]]
            if a != b:
                linked[linked == max(a, b)] = min(a, b)
                pick.append((node[p], node[q]))
                if len(np.unique(linked)) == len(np.unique(joined)):
                    break
        return pa.table({"a": pa.array([p for p, _ in pick], pa.int64()), "b": pa.array([q for _, q in pick], pa.int64())})

    return rows.groupBy("key", "i", "j").applyInArrow(compare, "a long, b long")


class _Links:
    """What is linked so far: each document with the smallest one of its group."""

    def __init__(self):
        self.roots: DataFrame | None = None

    def add(self, found: DataFrame) -> None:
        paths: list[str] = []
        found = written(found, "links", paths)
        if self.roots is not None:
            found = found.unionByName(self.roots.where("node != root").select(F.col("node").alias("a"), F.col("root").alias("b")))
        self.roots = cut(components(found))
        discard(self.roots.sparkSession, paths)

    def open(self, members: DataFrame) -> DataFrame:
        """``key, node, root, n`` of buckets in which two documents or more aren't linked."""
        m = members.select("key", "node")
        if self.roots is None:
            m = m.withColumn("root", F.col("node"))
        else:
            m = m.join(self.roots.withColumnRenamed("node", "_n"), F.col("node") == F.col("_n"), "left").select("key", "node", F.coalesce("root", "node").alias("root"))
        apart = m.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.count("*").alias("n")).where("lo < hi").select(F.col("key").alias("_k"), "n")
        return cut(m.join(cut(apart), F.col("key") == F.col("_k")).drop("_k"))


def _digest(data: Column) -> Column:
    return F.substring(F.unhex(F.sha2(data, 256)), 1, 16)


def find_groups(docs: DataFrame) -> DataFrame:
    """``doc_id, digest, class_id, group_id, kept`` for each row: smallest id with the same text, and smallest id of the group."""
    spark = docs.sparkSession
    d = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("data")).withColumn("digest", _digest(F.col("data")))
    classes = d.where("doc_id is not null").groupBy("digest").agg(F.min("doc_id").alias("class_id"), F.first("data").alias("data"))
    tables: list[str] = []
    classes = written(classes.withColumn("node", F.monotonically_increasing_id()), "classes", tables)
    names = classes.select(F.col("digest").alias("_d"), "class_id", "node")
    placed = d.select("doc_id", "digest").join(names, (F.col("digest") == F.col("_d")) & F.col("doc_id").isNotNull(), "left").drop("_d")
    placed = cut(placed)
    idf = spark.sparkContext.broadcast(idf_table(document_frequencies(classes), classes.count()))
    signatures_: list[str] = []
    signed = written(signatures(classes.select("node", "data"), idf, BANDS * ROWS), "signatures", signatures_).where("size(samples) > 0")
    keys = F.array(*[F.xxhash64(F.lit(i), *[F.col("samples")[i * ROWS + j] for j in range(ROWS)]) for i in range(BANDS)])
    links = _Links()
    members = links.open(cut(signed.select("node", F.explode(keys).alias("key"))))
    discard(spark, signatures_)
    # texts of the classes that meet another one
    wanted = members.select(F.col("node").alias("_n")).distinct()
    texts = written(classes.select("node", "data").join(wanted, F.col("node") == F.col("_n")).drop("_n"), "candidates", tables)

    for turn in range(HUB_ROUNDS):
        if members.isEmpty():
            break
        links.add(_verify(_hub_pairs(members, turn), texts, idf))
        members = links.open(members)
    if not members.isEmpty():
        links.add(_cells(members, texts, idf))
    if links.roots is None:
        out = placed.withColumn("group_id", F.col("class_id")).withColumn("head", F.col("node"))
    else:
        linked = links.roots.join(names.select(F.col("node").alias("_n"), "class_id"), F.col("node") == F.col("_n"))
        heads = linked.groupBy("root").agg(F.min(F.struct("class_id", "node")).alias("h")).select(F.col("root").alias("_r"), F.col("h.class_id").alias("group_id"), F.col("h.node").alias("head"))
        # a group may hold a third of all nodes: it is dealt out over several tasks
        heads = heads.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(DEAL - 1))))
        dealt = links.roots.withColumn("_t", F.pmod(F.xxhash64("node"), F.lit(DEAL)).cast("int"))
        named = cut(dealt.join(heads, (F.col("root") == F.col("_r")) & (F.col("_t") == F.col("_s"))).select(F.col("node").alias("_n"), "group_id", "head"))
        out = placed.join(named, F.col("node") == F.col("_n"), "left")
        out = out.withColumn("group_id", F.coalesce("group_id", "class_id")).withColumn("head", F.coalesce("head", "node"))
    discard(spark, tables)
    kept = F.coalesce((F.col("doc_id") == F.col("group_id")) & (F.col("node") == F.col("head")), F.lit(True))
    return out.select("doc_id", "digest", "class_id", "group_id", kept.alias("kept"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    return find_groups(need(docs, doc_id="long", text="string")).drop("digest")


def deduplicated(docs: DataFrame) -> DataFrame:
    """One document of each group, with all its columns."""
    s = need(docs, doc_id="long", text="string", lang="string", source="string", n_chars="long")
    gone = find_groups(s.select("doc_id", "text")).where(~F.col("kept")).select(F.col("doc_id").alias("_gone"), F.col("digest").alias("_text")).distinct()
    own = _digest(F.coalesce(F.col("text"), F.lit("")).cast("binary"))
    stay = s.withColumn("_own", own).join(cut(gone), (F.col("doc_id") == F.col("_gone")) & (F.col("_own") == F.col("_text")), "left_anti")
    return stay.select(*[c for c in s.columns if c in docs.columns])
