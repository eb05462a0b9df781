"""Linear scan, the baseline of all: queries broadcast behind a check of their number, distances as Column expressions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.metrics import Metric

#: More queries than this are dealt against objects in blocks instead of being broadcast.
BROADCAST_QUERIES = 20_000


def _against(objs: DataFrame, queries: DataFrame, metric: Metric) -> DataFrame:
    n = queries.count()
    if n <= BROADCAST_QUERIES:
        return objs.select("obj_id", "obj").join(F.broadcast(queries), how="cross").withColumn("dist", metric.expr(F.col("obj"), F.col("q_obj")))
    blocks = -(-n // BROADCAST_QUERIES)
    q = queries.withColumn("_b", F.pmod(F.xxhash64("query_id"), F.lit(blocks)))
    o = objs.select("obj_id", "obj").withColumn("_b", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))
    return o.join(q, "_b").drop("_b").withColumn("dist", metric.expr(F.col("obj"), F.col("q_obj")))


def scan_range(objs: DataFrame, queries: DataFrame, metric: Metric) -> DataFrame:
    return _against(objs, queries, metric).where("dist <= r").select("query_id", "obj_id", "dist")


def scan_knn(objs: DataFrame, queries: DataFrame, metric: Metric) -> DataFrame:
    w = Window.partitionBy("query_id").orderBy("dist", "obj_id")
    return _against(objs, queries, metric).withColumn("rank", F.row_number().over(w)).where("rank <= k").select("query_id", "obj_id", "dist", "rank")


def max_distance(objs: DataFrame, queries: DataFrame, metric: Metric) -> DataFrame:
    return _against(objs, queries, metric).agg(F.max("dist").alias("max_dist"))


#: Values of a part whose bits are free inside one group of ``hamming_join``, and the pairs that are compared at once.
FREE_BITS, AT_ONCE = 5, 1 << 18


def hamming_join(objs: DataFrame, r: int, bits: int = 48) -> DataFrame:
    """``query_id, obj_id, dist`` of all pairs of different ids of ``obj_id, obj`` (integers of so many bits) at Hamming distance r or less.

    Of r // 2 + 1 parts of the bits (or more), one differs in one bit at most. Rows whose part agrees but for a few free bits lie in one group,
    once for each choice of free bits; there, cells of equal parts are compared with themselves and with those one free bit away. A pair is
    told by the first part that finds it. Exact.
    """
    parts = max(r // 2 + 1, -(-bits // 12))
    cuts = [bits * i // parts for i in range(parts + 1)]
    dealt, choices = [], []  # choices: first bit and width of the part, free bits, are equal parts compared here
    for lo, hi in zip(cuts, cuts[1:], strict=False):
        part = F.shiftrightunsigned(F.col("obj"), lo).bitwiseAND(F.lit((1 << (hi - lo)) - 1).cast("long"))
        for first in range(0, hi - lo, FREE_BITS):
            free = list(range(first, min(first + FREE_BITS, hi - lo)))
            fixed = part.bitwiseAND(F.lit(~sum(1 << x for x in free)).cast("long"))
            dealt.append(fixed.bitwiseOR(F.lit(len(choices) << 48).cast("long")))
            choices.append((lo, hi - lo, free, first == 0))
    masks = [((1 << (hi - lo)) - 1) << lo for lo, hi in zip(cuts, cuts[1:], strict=False)]

    def meet(t: pa.Table) -> pa.Table:
        ids, obj = t["obj_id"].to_numpy(), t["obj"].to_numpy().view(np.uint64)
        lo, width, free, equal = choices[t["_k"][0].as_py() >> 48]
        part = (obj >> np.uint64(lo)).astype(np.int64) & ((1 << width) - 1)
        order = np.argsort(part, kind="stable")
        ids, obj = ids[order], obj[order]
        cells, starts = np.unique(part[order], return_index=True)
        at = dict(zip(cells.tolist(), zip(starts.tolist(), [*starts[1:].tolist(), len(obj)], strict=True), strict=True))
        left, right = [], []
        for cell, (i, j) in at.items():
            others = [(i, j)] if equal else []
            others += [at[cell | 1 << x] for x in free if not cell >> x & 1 and cell | 1 << x in at]
            for k, l in others:
                step = max(1, AT_ONCE // (l - k))
                for top in range(i, j, step):
                    b = obj[k:l] if k != i else obj[top:l]  # of equal parts, each pair once
                    y, x = np.nonzero(np.bitwise_count(obj[top : min(top + step, j), None] ^ b[None]) <= r)
                    y, x = y + top, x + (k if k != i else top)
                    ok = y < x if k == i else slice(None)
                    left.append(y[ok])
                    right.append(x[ok])
        a, b = (np.concatenate([np.zeros(0, np.int64), *x]) for x in (left, right))
        gap, found = obj[a] ^ obj[b], ids[a] != ids[b]
        for mask in masks:
            if mask >> lo & 1:
                break
            found &= np.bitwise_count(gap & np.uint64(mask)) > 1
        a, b, d = a[found], b[found], np.bitwise_count(gap[found]).astype(float)
        return pa.table({"query_id": np.concatenate([ids[a], ids[b]]), "obj_id": np.concatenate([ids[b], ids[a]]), "dist": np.concatenate([d, d])})

    rows = objs.select(F.col("obj_id").cast("long"), F.col("obj").cast("long"), F.explode(F.array(*dealt)).alias("_k"))
    return rows.groupBy("_k").applyInArrow(meet, "query_id long, obj_id long, dist double")


def edit1_join(objs: DataFrame, queries: DataFrame, metric: Metric) -> DataFrame:
    """Range join of words at edit distance 1 or less: such words are equal or become so by leaving out one letter of either or both. Exact."""
    keys = "array_distinct(concat(array({0}), transform(sequence(1, length({0})), i -> concat(substring({0}, 1, i - 1), substring({0}, i + 1)))))"
    a = queries.select("query_id", "q_obj", F.explode(F.expr(keys.format("q_obj"))).alias("_k"))
    b = objs.select("obj_id", "obj", F.explode(F.expr(keys.format("obj"))).alias("_l"))
    met = a.join(b, F.col("_k") == F.col("_l")).select("query_id", "q_obj", "obj_id", "obj").distinct()
    return met.withColumn("dist", metric.expr(F.col("obj"), F.col("q_obj"))).where("dist <= 1").select("query_id", "obj_id", "dist")
