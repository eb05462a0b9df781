"""Near-duplicate vectors by spherical-cap filters with a structured random product code.

A direction of the code is a choice of one of B random codewords for each of the m parts of a vector. A vector belongs
to the filters of all directions with which its inner product exceeds a threshold; they are listed part by part, and
partial sums that can't reach the threshold any more are left out (list decoding). Vectors that share a filter are
compared by cosine in double precision. Equal vectors form one class first and are compared once.

For each length, the number of its vectors sets the threshold (so that a filter holds BUCKET vectors on average, see EDGE), the code
has so many directions that two vectors at the limit share SHARED filters on average, spread over CODES independent codes.
Both come from the probabilities of one spherical cap and of two in that dimension. Where so many filters would cost no less
than all pairs (few vectors, or too few dimensions), all vectors of the length are compared with each other, chunk by chunk.

Edge cases: vectors that are null, empty, zero or hold null or non-finite components link with nothing, and so do rows
of a null vec_id; vectors of different lengths never link; repeated rows are vectors of their own; an empty table
gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, need, written
from .graph import components, local_roots

LIMIT = 0.9
BUCKET = 24
SHARED = 18
#: Independent codes, each with a rotation of its own: shared filters of one code come in clumps.
CODES = 6
#: Two vectors at the limit share no filter beyond the inner product of each with their middle, and few clumps of filters near it:
#: the threshold stays below this share of it, at the price of larger filters in few dimensions.
EDGE = 0.92
#: Larger filters are compared in pairs of chunks of so many vectors.
CHUNK = 1024


def _tail(z: np.ndarray, dim: int) -> np.ndarray:
    """P(a coordinate of a random unit vector > z); its angle has density cos ** (dim - 2)."""
    z = np.clip(z, -1.0, 1.0)
    if dim < 2:
        return np.where(z < -1, 1.0, np.where(z < 1, 0.5, 0.0))
    # a fine grid towards the pole, where the tail is tiny
    grid = np.concatenate([np.linspace(-math.pi / 2, 0, 2001), np.linspace(0, math.pi / 2, 20001)[1:]])
    density = np.cos(grid) ** (dim - 2)
    steps = (density[1:] + density[:-1]) / 2 * np.diff(grid)
    beyond = np.concatenate([np.cumsum(steps[::-1])[::-1], [0.0]])
    return np.interp(np.arcsin(z), grid, beyond / beyond[0])


def _both(s: float, rho: float, dim: int) -> float:
    """P(u.x > s, u.y > s) for a random unit vector u and unit vectors x, y of cosine rho."""
    angle = np.linspace(math.asin(min(s, 1.0)), math.pi / 2, 4001)
    x, across = np.sin(angle), np.cos(angle)
    whole = np.linspace(-math.pi / 2, math.pi / 2, 20001)
    pdf = across ** (dim - 2) / np.trapezoid(np.cos(whole) ** (dim - 2), whole)
    # what is left of u is a random direction of one dimension less, shortened to cos(angle)
    need_ = (s - rho * x) / math.sqrt(1 - rho * rho)
    with np.errstate(divide="ignore", invalid="ignore"):
        z = np.where(across > 1e-12, need_ / across, np.where(need_ < 0, -1.0, 1.0))
    return float(np.trapezoid(pdf * _tail(z, dim - 1), angle))


def code_shape(n: int, dim: int, limit: float = LIMIT) -> tuple[float, int, int] | None:
    """(threshold of the inner product, parts, codewords a part) for n vectors of a length; None where comparing all pairs is no dearer."""
    if n <= BUCKET or dim < 3 or not 0 < limit:
        return None
    rho, p = min(limit, 1 - 1e-9), BUCKET / n
    lo, hi = 0.0, 1.0
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if float(_tail(np.array(mid), dim)) > p else (lo, mid)
    lo = min(lo, EDGE * math.sqrt((1 + rho) / 2))
    p, both = float(_tail(np.array(lo), dim)), _both(lo, rho, dim)
    # a vector lies in SHARED * p / both filters of p * n vectors each
    if both <= 0 or SHARED * p / both * p >= 1:
        return None
    directions = max(SHARED / CODES / both, 1.0)
    parts = max(2, math.ceil(math.log(directions) / math.log(2048)))
    return None if parts > dim // 4 else (lo, parts, math.ceil(directions ** (1 / parts)))


def codewords(dim: int, parts: int, size: int, seed: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """A rotation, and for each part (size, its length): random directions, scaled so that a whole direction has unit length."""
    rng = np.random.default_rng([seed, dim, parts, size])
    turn = np.linalg.qr(rng.standard_normal((dim, dim)))[0]
    out = []
    for own in np.array_split(np.arange(dim), min(parts, dim)):
        c = rng.standard_normal((size, len(own)))
        out.append(c / np.linalg.norm(c, axis=1, keepdims=True) * math.sqrt(len(own) / dim))
    return turn, out


def list_decode(x: np.ndarray, code: list[np.ndarray], threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """(row, filter) of every direction whose inner product with the row exceeds the threshold."""
    splits = np.cumsum([c.shape[1] for c in code])[:-1]
    sums = [part @ c.T for part, c in zip(np.split(x, splits, axis=1), code, strict=True)]
    best = np.cumsum([s.max(axis=1) for s in sums[::-1]], axis=0)[::-1]  # best of this part and the later ones
    row = np.arange(len(x))
    key = np.zeros(len(x), np.int64)
    have = np.zeros(len(x))
    for j, s in enumerate(sums):
        later = best[j + 1][row] if j + 1 < len(sums) else np.zeros(len(row))
        keep = []
        for lo in range(0, len(row), 4096):  # bounded: 4096 rows of B sums
            part = slice(lo, lo + 4096)
            total = have[part, None] + s[row[part]]
            r, w = np.nonzero(total + later[part, None] > threshold)
            keep.append((row[part][r], key[part][r] * len(code[j]) + w, total[r, w]))
        row, key, have = (np.concatenate(v) for v in zip(*keep, strict=True)) if keep else (row, key, have)
    return row, key


def filters_of(x: np.ndarray, codes: list, shape: tuple[float, int, int]) -> tuple[np.ndarray, np.ndarray]:
    """(row, filter) over all codes of a length."""
    t, parts, size = shape
    found = [(r, k + c * size**parts) for c, (turn, code) in enumerate(codes) for r, k in [list_decode(x @ turn, code, t)]]
    r, f = (np.concatenate(v) for v in zip(*found, strict=True))
    return r, f


def _raw(embedding):
    """Unit vectors grouped by length, [(rows, matrix)], of the rows that count; and a function giving rows' own values."""
    col = embedding.cast(pa.list_(pa.float64()))
    flat = col.flatten()
    size = np.asarray(col.value_lengths().fill_null(0)).astype(np.int64)
    at = np.concatenate([[0], np.cumsum(size)])
    values = flat.to_numpy(zero_copy_only=False).astype(float)  # nulls become NaN
    groups = []
    for dim in np.unique(size[size > 0]):
        rows = np.nonzero(size == dim)[0]
        m = values[at[rows][:, None] + np.arange(dim)[None, :]]
        top = np.abs(m).max(axis=1)
        good = np.isfinite(m).all(axis=1) & (top > 0)
        m = m[good] / top[good, None]  # keeps tiny and huge components in range
        groups.append((rows[good], m / np.linalg.norm(m, axis=1, keepdims=True)))
    return groups, lambda rows: (values[at[r] : at[r + 1]] for r in rows)


def _pack(v: np.ndarray) -> bytes:
    """Single precision where it holds the values exactly."""
    with np.errstate(over="ignore"):
        short = v.astype("<f4")
    return b"4" + short.tobytes() if (short == v).all() else b"8" + v.astype("<f8").tobytes()


def _units(packed: list[bytes]) -> np.ndarray:
    """Unit vectors in double precision."""
    m = np.stack([np.frombuffer(x, "<f4" if x[:1] == b"4" else "<f8", offset=1).astype(float) for x in packed])
    m = m / np.abs(m).max(axis=1, keepdims=True)
    return m / np.linalg.norm(m, axis=1, keepdims=True)


def _width(packed: bytes) -> int:
    return (len(packed) - 1) // (4 if packed[:1] == b"4" else 8)


def _classed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        groups, values = _raw(b.column("embedding"))
        digest, unit = [None] * b.num_rows, [None] * b.num_rows
        for rows, m in groups:
            for r, v, raw in zip(rows, np.round(m, 15) + 0.0, values(rows), strict=True):
                digest[r] = hashlib.blake2b(v.tobytes(), digest_size=16).digest()
                unit[r] = _pack(raw)
        yield pa.RecordBatch.from_arrays([b.column("vec_id"), pa.array(digest, pa.binary()), pa.array(unit, pa.binary())], ["vec_id", "digest", "unit"])


def _links(one: tuple, two: tuple, f: int, limit: float, same: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(index into one, index into two, first filter that both share?) of all pairs at the limit or above."""
    sims = one[2] @ two[2].T
    if same:
        sims = np.triu(sims, 1) if limit > 0 else sims
    a, b = np.nonzero(sims >= limit)
    first = np.ones(len(a), bool)
    if not len(a):
        return a, b, first
    # only earlier filters of vectors that have a pair count, and of those only filters that several lists name
    x, y = np.unique(a), np.unique(b)
    early = np.concatenate([one[3][x], two[3][y]])
    row, place = np.nonzero((early >= 0) & (early < f))
    names, which, often = np.unique(early[row, place], return_inverse=True, return_counts=True)
    keep = often[which] > 1
    row, which = row[keep], (np.cumsum(often > 1) - 1)[which[keep]]
    earlier = np.zeros((len(x), len(y)), bool)
    order = np.argsort(which, kind="stable")
    row, which = row[order], which[order]
    several = int((often > 1).sum())
    for lo in range(0, several, 4096):  # bounded: 4096 filters of two chunks
        s = slice(*np.searchsorted(which, [lo, lo + 4096]))
        named = np.zeros((len(early), min(4096, several - lo)), np.float32)
        named[row[s], which[s] - lo] = 1
        earlier |= named[: len(x)] @ named[len(x) :].T > 0
    first = ~earlier[np.searchsorted(x, a), np.searchsorted(y, b)]
    return a, b, first


def link_vectors(vectors: DataFrame, limit: float = LIMIT) -> DataFrame:
    """``vec_id, n_links, component_id, kept`` for each row."""
    spark = vectors.sparkSession
    v = need(vectors, vec_id="long", embedding="array<double>")
    v = written(v.mapInArrow(_classed, "vec_id long, digest binary, unit binary"), "vectors")
    classes = v.where("digest is not null and vec_id is not null").groupBy("digest").agg(F.min("vec_id").alias("class_id"), F.count("*").alias("size"))
    placed = v.drop("unit").join(classes.withColumnRenamed("digest", "_d"), (F.col("digest") == F.col("_d")) & F.col("vec_id").isNotNull(), "left").drop("_d", "digest")
    placed = cut(placed)
    heads = placed.where("vec_id = class_id").dropDuplicates(["vec_id"]).select(F.col("vec_id").alias("_v"), "size")
    reps = v.where("digest is not null").join(heads, F.col("vec_id") == F.col("_v")).select("vec_id", "size", "unit").dropDuplicates(["vec_id"])
    width = F.expr("int((length(unit) - 1) / if(substring(unit, 1, 1) = X'34', 4, 8))")
    lengths = reps.groupBy(width.alias("dim")).count().collect()  # a row for each length of vectors
    shapes = {r["dim"]: code_shape(r["count"], r["dim"], limit) for r in lengths}
    kind = np.int32 if all(CODES * x[2] ** x[1] < 1 << 31 for x in shapes.values() if x) else np.int64

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes: dict[int, list] = {}
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                b = batch.slice(lo, 256)
                units = b.column("unit").to_pylist()
                by: dict[int, list[int]] = {}
                for i, u in enumerate(units):
                    by.setdefault(_width(u), []).append(i)
                for dim, rows in by.items():
                    if shapes[dim] is None:  # one filter of all
                        r, f = np.arange(len(rows)), np.zeros(len(rows), np.int64)
                    else:
                        if dim not in codes:
                            codes[dim] = [codewords(dim, *shapes[dim][1:], seed) for seed in range(CODES)]
                        r, f = filters_of(_units([units[i] for i in rows]), codes[dim], shapes[dim])
                    order = np.lexsort((f, r))
                    r, f = r[order], f[order]
                    at = np.searchsorted(r, np.arange(len(rows) + 1))
                    lists = pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(f.astype(kind)))
                    take = pa.array(rows)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(rows), dim, np.int32)), b.column("vec_id").take(take), b.column("size").take(take), b.column("unit").take(take), lists],
                        ["dim", "vec_id", "size", "unit", "filters"],
                    )

    # decoded once: a row for each vector, with the list of its filters
    decoded = written(reps.mapInArrow(decode, f"dim int, vec_id long, size long, unit binary, filters array<{'int' if kind is np.int32 else 'bigint'}>"), "filters")
    counts = decoded.select("dim", F.explode("filters").alias("filter")).groupBy("dim", "filter").agg(F.count("*").alias("n"))
    # filters with very many vectors are dealt out as pairs of chunks
    hot = counts.where(F.col("n") > CHUNK).select(F.col("dim").alias("_dim"), F.col("filter").alias("_f"), F.ceil(F.col("n") / CHUNK).cast("int").alias("chunks"))
    hot = cut(hot)
    rows = decoded.select("*", F.explode("filters").alias("filter"))
    rows = rows.join(hot, (F.col("dim") == F.col("_dim")) & (F.col("filter") == F.col("_f")), "left").drop("_dim", "_f")
    own = F.pmod(F.xxhash64("vec_id"), F.col("chunks")).cast("int")
    rows = rows.withColumn("chunk", F.when(F.col("chunks").isNull(), F.lit(0)).otherwise(own))
    other = F.explode(F.when(F.col("chunks").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("chunks") - 1)))
    rows = rows.withColumn("other", other).select("dim", "filter", F.least("chunk", "other").alias("c1"), F.greatest("chunk", "other").alias("c2"), "chunk", "vec_id", "size", "unit", "filters")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def done(parts_: list[pa.RecordBatch]) -> pa.RecordBatch:
            t_ = pa.Table.from_batches(parts_)
            ids, sizes = np.asarray(t_.column("vec_id")), np.asarray(t_.column("size"))
            f, c1, c2 = (t_.column(k)[0].as_py() for k in ("filter", "c1", "c2"))
            x = _units(t_.column("unit").to_pylist())
            lists = t_.column("filters").combine_chunks()
            n = np.asarray(lists.value_lengths()).astype(np.int64)
            padded = np.full((len(ids), int(n.max())), -1, np.int64)
            padded[np.arange(padded.shape[1])[None, :] < n[:, None]] = np.asarray(lists.flatten())
            chunk = np.asarray(t_.column("chunk"))
            left, right = np.nonzero(chunk == c1)[0], np.nonzero(chunk == c2)[0]
            pick = lambda i: (ids[i], sizes[i], x[i], padded[i])
            a, b, first = _links(pick(left), pick(right), f, limit, c1 == c2)
            a, b = left[a], right[b]
            weight = np.bincount(a[first], sizes[b[first]], len(ids)) + np.bincount(b[first], sizes[a[first]], len(ids))
            order = np.argsort(ids)
            place = np.empty(len(ids), np.int64)
            place[order] = np.arange(len(ids))
            root = order[local_roots(len(ids), place[a], place[b])][place]
            said = (weight > 0) | (root != np.arange(len(ids)))
            return pa.RecordBatch.from_arrays([pa.array(ids[said]), pa.array(ids[root[said]]), pa.array(weight[said].astype(np.int64))], ["vec_id", "root", "links"])

        held, key = [], None
        for batch in batches:
            keys = np.stack([np.asarray(batch.column(k)).astype(np.int64) for k in ("dim", "filter", "c1", "c2")], axis=1)
            edges = [0, *(np.nonzero((keys[1:] != keys[:-1]).any(axis=1))[0] + 1), len(keys)]
            for lo, hi in zip(edges, edges[1:], strict=False):
                if lo == hi:
                    continue
                if key is not None and tuple(keys[lo]) != key:
                    yield done(held)
                    held = []
                key = tuple(keys[lo])
                held.append(batch.slice(lo, hi - lo))
        if held:
            yield done(held)

    dealt = rows.repartition("dim", "filter", "c1", "c2").sortWithinPartitions("dim", "filter", "c1", "c2")
    found = written(dealt.mapInArrow(compare, "vec_id long, root long, links long"), "links")
    links = found.groupBy("vec_id").agg(F.sum("links").alias("links")).withColumnRenamed("vec_id", "_v")
    roots = components(found.select(F.col("vec_id").alias("a"), F.col("root").alias("b")))
    heads = heads.join(links, "_v", "left").join(roots.withColumnRenamed("node", "_n"), F.col("_v") == F.col("_n"), "left")
    heads = heads.select(F.col("_v").alias("_c"), (F.coalesce("links", F.lit(0)) + F.col("size") - 1).alias("n_links"), F.coalesce("root", "_v").alias("component_id"))
    out = placed.join(heads, F.col("class_id") == F.col("_c"), "left")
    component = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"))
