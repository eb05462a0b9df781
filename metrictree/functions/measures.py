"""Measures of metrics, trees, answers and costs."""

from __future__ import annotations

import math
import time

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .geometry import LEAF
from .metrics import Metric


def check_metric(objs: DataFrame, metric: Metric, sample: int = 25) -> DataFrame:
    """Violations of identity, symmetry and the triangle inequality among the first ``sample`` objects."""
    s = objs.orderBy("prio", "obj_id").limit(sample).select("obj_id", "obj")
    x, y = s.toDF("a", "oa"), s.toDF("b", "ob")
    d = x.join(F.broadcast(y), how="cross").select("a", "b", metric.expr(F.col("oa"), F.col("ob")).alias("d"), metric.expr(F.col("ob"), F.col("oa")).alias("back")).cache()
    identity = d.agg(F.count_if((F.col("a") == F.col("b")) != (F.abs("d") < 1e-9)).alias("identity"), F.count_if(F.abs(F.col("d") - F.col("back")) > 1e-9).alias("symmetry"))
    e = d.select(F.col("a").alias("b2"), F.col("b").alias("c"), F.col("d").alias("d2"))
    f = d.select(F.col("a").alias("a3"), F.col("b").alias("c3"), F.col("d").alias("d3"))
    triples = d.join(F.broadcast(e), F.col("b") == F.col("b2")).join(F.broadcast(f), (F.col("a") == F.col("a3")) & (F.col("c") == F.col("c3")))
    return identity.join(triples.agg(F.count_if(F.col("d3") > F.col("d") + F.col("d2") + 1e-9).alias("triangle")), how="cross")


def intrinsic_dim(objs: DataFrame, metric: Metric, sample: int = 100, form: str = "standard") -> DataFrame:
    """Mean and variance of distances between the first objects, and mu**2 / (2 var) ('printed': mu**2 / var)."""
    s = objs.orderBy("prio", "obj_id").limit(sample).select("obj_id", "obj")
    pairs = s.toDF("a", "oa").join(F.broadcast(s.toDF("b", "ob")), F.col("a") < F.col("b"))
    t = pairs.select(metric.expr(F.col("oa"), F.col("ob")).alias("d")).agg(F.avg("d").alias("mu"), F.var_pop("d").alias("var"))
    return t.select(F.round("mu", 6).alias("mu"), F.round("var", 6).alias("var"), F.round(F.col("mu") ** 2 / ((2 if form == "standard" else 1) * F.col("var")), 4).alias("dim"))


def local_dim(objs: DataFrame, metric: Metric, k: int = 20, sample: int = 10) -> DataFrame:
    """Maximum-likelihood local dimension of the first objects from their k nearest others, and ``obj_id, lid``."""
    s = objs.orderBy("prio", "obj_id").limit(sample).select(F.col("obj_id").alias("q"), F.col("obj").alias("oq"))
    d = objs.select("obj_id", "obj").join(F.broadcast(s), F.col("obj_id") != F.col("q")).withColumn("d", metric.expr(F.col("obj"), F.col("oq")))
    w = Window.partitionBy("q").orderBy("d", "obj_id")
    near = d.withColumn("i", F.row_number().over(w)).where(F.col("i") <= k)
    far = Window.partitionBy("q")
    near = near.withColumn("top", F.max("d").over(far)).where("d > 0 and top > d")
    return near.groupBy("q").agg((-F.count("*") / F.sum(F.log(F.col("d") / F.col("top")))).alias("lid")).select(F.col("q").alias("obj_id"), F.round("lid", 6).alias("lid"))


def classic_hst(objs: DataFrame, metric: Metric, geometry, levels: int) -> DataFrame:
    """``obj_id, level, center``: one random order, one radius a level; the first object within it. For small sets: all pairs."""
    x = objs.select("obj_id", "obj")
    c = objs.select(F.col("obj_id").alias("center"), F.col("obj").alias("co"), "prio")
    d = x.join(F.broadcast(c), how="cross").select("obj_id", "center", "prio", metric.expr(F.col("obj"), F.col("co")).alias("d"))
    radii = F.explode(F.array(*[F.struct(F.lit(i).alias("level"), F.lit(float(geometry.w(i))).alias("w")) for i in range(1, levels + 1)]))
    return d.withColumn("x", radii).where("d <= x.w").groupBy("obj_id", F.col("x.level").alias("level")).agg(F.min_by("center", "prio").alias("center"))


def tree_stretch(searcher, height: int | None = None) -> float:
    """Largest tree distance over true distance of all pairs of a small index."""
    worst, g = 0.0, searcher.geometry
    height = height or max((l for levs in searcher.levs.values() for l in levs if l < LEAF), default=1)
    every = np.arange(len(searcher.ids))
    for row in every:
        q = _stored(searcher, row)
        d = searcher.metric.many(q, searcher.store, every)
        level = common_levels(searcher, int(row))
        ok = every != row
        if ok.any():
            t = 2 * g.w(level[ok]) * (2 - 2.0 ** (level[ok] - height))
            worst = max(worst, float((t / d[ok]).max()))
    return worst


def _stored(searcher, row: int):
    s = searcher.store
    return s[0][row, : s[1][row]] if isinstance(s, tuple) else s[row]


def common_levels(searcher, row: int) -> np.ndarray:
    """For every leaf, the level of its lowest common ancestor with a leaf (its own entry is meaningless)."""
    out = np.ones(len(searcher.ids), np.int64)
    for lo, hi, level in _ancestors(searcher, row):
        out[lo:hi] = np.maximum(out[lo:hi], level)
    return out


def _ancestors(searcher, row: int) -> list[tuple[int, int, int]]:
    out, c = [], row
    while True:
        for lev, r in zip(searcher.levs[c], searcher.rs[c], strict=True):
            if lev < LEAF and c <= row < r:
                out.append((c, r, lev))
        if c == searcher.root:
            return out
        c = int(searcher.parent[c])


def contractive_range(searcher, row: int, r: float, stretch: float) -> tuple[np.ndarray, np.ndarray, int]:
    """Filter by tree distance / stretch for a query that is a leaf, then refine: (rows, distances, candidates)."""
    g = searcher.geometry
    height = max((l for levs in searcher.levs.values() for l in levs if l < LEAF), default=1)
    level = common_levels(searcher, row)
    near = np.flatnonzero(2 * g.w(level) * (2 - 2.0 ** (level - height)) / stretch <= r + searcher.metric.slack)
    near = np.union1d(near, [row])
    d = searcher.metric.many(_stored(searcher, row), searcher.store, near)
    return near[d <= r], d[d <= r], len(near)


def theory_stretch(n: int) -> float:
    return 96 * math.log(max(n, 2))


def page_counts(touched: list[int], page_records: int, cache_pages: int) -> int:
    """Pages read for a sequence of record positions with a least-recently-used cache."""
    cache: dict[int, None] = {}
    read = 0
    for p in (t // page_records for t in touched):
        if p in cache:
            cache.pop(p)
        else:
            read += 1
            if len(cache) >= cache_pages:
                cache.pop(next(iter(cache)))
        cache[p] = None
    return read


def exactness(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """Answers in both, missing and spurious, by query and object."""
    a = answers.select("query_id", "obj_id").distinct().withColumn("x", F.lit(1))
    t = truth.select("query_id", "obj_id").distinct().withColumn("y", F.lit(1))
    j = a.join(t, ["query_id", "obj_id"], "full_outer")
    return j.agg(F.count_if(F.col("x").isNotNull() & F.col("y").isNotNull()).alias("both"), F.count_if(F.col("x").isNull()).alias("missing"), F.count_if(F.col("y").isNull()).alias("spurious"))


def best_of(results: DataFrame, setting: list[str], measure: str) -> DataFrame:
    """The winning method of each setting."""
    return results.groupBy(*setting).agg(F.min_by("method", measure).alias("winner"), F.min(measure).alias(measure))


def compare(results: DataFrame, base: str, setting: list[str], measure: str) -> DataFrame:
    """How many times the base's cost each method takes, for each setting."""
    b = results.where(F.col("method") == base).select(*[F.col(s).alias(f"_{s}") for s in setting], F.col(measure).alias("_base"))
    on = [F.col(s) == F.col(f"_{s}") for s in setting]
    return results.join(F.broadcast(b), on).withColumn("times_base", F.col(measure) / F.col("_base")).drop("_base", *[f"_{s}" for s in setting])


def timed(make) -> float:
    """Seconds that a DataFrame takes to be made and read to its end."""
    start = time.time()
    make().write.format("noop").mode("overwrite").save()
    return time.time() - start


def trace_stats(objects: DataFrame) -> DataFrame:
    """Centers that objects were compared with while the tree was built, against ln n."""
    return objects.agg(F.count("*").alias("n"), F.sum("n_centers").cast("long").alias("total"), F.avg("n_centers").alias("mean"), F.max("n_centers").alias("most"), F.log(F.count("*").cast("double")).alias("ln_n"))


