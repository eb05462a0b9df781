"""Language ID by the nearest of several centroids for each language.

A text is lower-cased, what isn't a letter becomes space, and runs of space count once. It is turned into counts of byte 2- and 3-grams, hashed into DIMS bins, weighted by the inverse
document frequency over all learnable documents, and normalised. Each language has up to CENTROIDS centres, found by spherical k-means on a
sample of at most about SAMPLE of its rows. The prediction is the language of the centre with the highest cosine. A text
farther from that centre than nearly all of the sample is marked as rejected.

Edge cases: a null text or one without a letter is ``und`` with score 0; without learnable rows all are ``und``;
repeated rows count as often as they occur; texts are read whole; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import flat_bytes, need

DIMS = 4096
CENTROIDS = 4
SAMPLE = 1000
#: Share of the sample that may lie beyond the rejection distance.
REJECT = 0.002
#: ASCII bytes other than letters are spaces.
_PLAIN = np.array([c if c > 127 or chr(c).isalpha() else 32 for c in range(256)], np.uint32)
_GROUP_DOCS, _GROUP_BYTES = 128, 1 << 20


def gram_counts(data: np.ndarray, off: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
    """(first, end, counts (end - first, DIMS)) for groups of texts; a long text is taken in pieces."""
    n, start = len(off) - 1, 0
    while start < n:
        end = min(n, start + _GROUP_DOCS, max(start + 1, int(np.searchsorted(off, off[start] + _GROUP_BYTES, "right")) - 1))
        counts = np.zeros((end - start) * DIMS)
        for lo in range(int(off[start]), int(off[end]), _GROUP_BYTES):
            hi = min(int(off[end]), lo + _GROUP_BYTES)
            b = _PLAIN[data[lo : min(hi + 2, int(off[end]))]]
            blank = np.append((b[:-1] == 32) & (b[1:] == 32), False)
            at = np.searchsorted(off[start : end + 1], np.arange(lo, hi), "right") - 1 if end - start > 1 else np.zeros(hi - lo, np.int64)
            left = off[start + 1 : end + 1][at] - np.arange(lo, hi)
            for width in (2, 3):
                m = min(hi - lo, len(b) - width + 1)
                if m <= 0:
                    continue
                code = np.full(m, width, np.uint32)
                for j in range(width):
                    code = code * np.uint32(0x01000193) ^ b[j : j + m]
                ok = (left[:m] >= width) & ~blank[:m]  # no two spaces side by side
                if width == 3:
                    ok &= ~blank[1 : m + 1]
                code = (code * np.uint32(0x9E3779B1)) >> np.uint32(32 - DIMS.bit_length() + 1)
                counts += np.bincount(at[:m][ok] * DIMS + code[ok], minlength=len(counts))
        yield start, end, counts.reshape(-1, DIMS)
        start = end


def vectors(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    x = np.log1p(counts) * idf
    size = np.linalg.norm(x, axis=1, keepdims=True)
    return np.divide(x, size, out=np.zeros_like(x), where=size > 0)


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Up to k unit centres; the first is the row nearest to the mean, each next one the row farthest from those before."""
    k = min(k, len(x))
    centres = x[[int(np.argmax(x @ x.mean(axis=0)))]]
    while len(centres) < k:
        centres = np.vstack([centres, x[int(np.argmin((x @ centres.T).max(axis=1)))]])
    for _ in range(rounds):
        own = np.argmax(x @ centres.T, axis=1)
        sums = np.stack([x[own == j].sum(axis=0) if (own == j).any() else centres[j] for j in range(k)])
        centres = sums / np.maximum(np.linalg.norm(sums, axis=1, keepdims=True), 1e-12)
    return centres


def _prepared(docs: DataFrame) -> DataFrame:
    d = need(docs, doc_id="long", text="string", lang="string")
    letters = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    return d.select("doc_id", "lang", letters.alias("letters"), F.when(letters, F.concat(F.lit(" "), F.lower("text"), F.lit(" ")).cast("binary")).alias("grams"))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def fit(docs: DataFrame, k: int = CENTROIDS, sample: int = SAMPLE) -> tuple[np.ndarray, list[str], np.ndarray, np.ndarray]:
    """(idf, language of each centre, centres, lowest accepted cosine of each centre) from the rows given."""
    spark = docs.sparkSession
    d = _prepared(docs).where(F.col("lang").isNotNull() & F.col("letters"))

    def frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(DIMS, np.int64)
        for b in batches:
            for _, _, c in gram_counts(*flat_bytes(b.column(0))):
                total += (c > 0).sum(axis=0)
        if total.any():
            yield pa.RecordBatch.from_pydict({"bin": pa.array(np.arange(DIMS, dtype=np.int32)), "n": pa.array(total)})

    n_of = {r["lang"]: r["n"] for r in d.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # one row for each language
    if not n_of:
        return np.ones(DIMS), [], np.zeros((0, DIMS)), np.zeros(0)
    df = np.zeros(DIMS)
    for r in d.select("grams").mapInArrow(frequencies, "bin int, n long").groupBy("bin").agg(F.sum("n").alias("n")).collect():
        df[r["bin"]] = r["n"]
    idf = np.log((1 + sum(n_of.values())) / (1 + df)) + 1
    sent = spark.sparkContext.broadcast(idf)
    share = F.create_map(*[F.lit(x) for lang, n in n_of.items() for x in (lang, min(1.0, sample / n))])[F.col("lang")]
    chosen = d.where(F.pmod(F.xxhash64(F.lit(11), "doc_id"), F.lit(1 << 20)) < share * (1 << 20))

    def centres(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        rows = [vectors(c, sent.value) for _, _, c in gram_counts(*flat_bytes(group.column("grams")))]
        x = np.concatenate(rows)
        x = x[np.lexsort(x[:, :8].T)]  # the order in which rows arrive must not matter
        c = spherical_kmeans(x, k)
        sims = x @ c.T
        own = sims.argmax(axis=1)
        least = [float(np.quantile(sims[own == j, j], REJECT)) if (own == j).any() else 1.0 for j in range(len(c))]
        return pa.table({"lang": pa.array([key[0].as_py()] * len(c)), "centre": pa.array([r.astype(np.float32).tobytes() for r in c], pa.binary()), "least": pa.array(least)})

    found = sorted((r["lang"], r["centre"], r["least"]) for r in chosen.groupBy("lang").applyInArrow(centres, "lang string, centre binary, least double").collect())
    c = np.stack([np.frombuffer(x, np.float32).astype(float) for _, x, _ in found]) if found else np.zeros((0, DIMS))
    return idf, [x for x, _, _ in found], c, np.array([x for _, _, x in found])


def predict(docs: DataFrame, model) -> DataFrame:
    """``doc_id, held_out, lang_pred, score, rejected`` for each row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    d = _prepared(docs).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "letters", "grams")

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        idf, langs, centres, least = sent.value
        names = np.array([*langs, "und"], object)
        for b in batches:
            if not b.num_rows:
                continue
            best, score = np.full(b.num_rows, len(langs)), np.zeros(b.num_rows)
            if langs:
                for lo, hi, c in gram_counts(*flat_bytes(b.column("grams"))):
                    sims = vectors(c, idf) @ centres.T
                    best[lo:hi], score[lo:hi] = sims.argmax(axis=1), sims.max(axis=1)
            letters = np.asarray(b.column("letters"))
            best = np.where(letters, best, len(langs))
            score = np.where(letters, np.clip(score, 0, 1), 0.0)
            far = (best < len(langs)) & (score < np.append(least, 0.0)[best])
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), pa.array(names[best], pa.string()), pa.array(score), pa.array(far)], ["doc_id", "held_out", "lang_pred", "score", "rejected"])

    return d.mapInArrow(label, "doc_id long, held_out boolean, lang_pred string, score double, rejected boolean")


def identify_languages(docs: DataFrame) -> DataFrame:
    return predict(docs, fit(docs.where(~held_out(F.col("`doc_id`")))))
