"""Measures over all pairs of a set: all objects are broadcast (LOCAL_OBJECTS at most), each task takes rows against all of them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import measures
from ..functions.geometry import LEAF
from ..functions.metrics import Metric
from .tree import LOCAL_OBJECTS, build_local
from .search import searcher

#: Candidates for a center are met so many at a time, in order of priority.
STEP = 1024


def _all(objs: DataFrame, *more: str) -> pd.DataFrame:
    n = objs.count()
    if n > LOCAL_OBJECTS:
        raise ValueError(f"{n} objects: all pairs of more than {LOCAL_OBJECTS} aren't taken")
    return objs.select("obj_id", "obj", "prio", *more).toPandas().sort_values(["prio", "obj_id"], ignore_index=True)


def _each_row(spark, n: int, value, run, schema: str) -> DataFrame:
    """run(value, rows) for rows 0 to n - 1, dealt to tasks in turns, since early rows may have more to do."""
    sent, tasks = spark.sparkContext.broadcast(value), 4 * spark.sparkContext.defaultParallelism

    def kernel(batches):
        for b in batches:
            for first in b["id"].tolist():
                yield run(sent.value, range(first, n, tasks))

    return spark.range(0, min(tasks, n), 1, max(1, min(tasks, n))).mapInPandas(kernel, schema)


def classic_hst(objs: DataFrame, metric: Metric, geometry, levels: int) -> DataFrame:
    """``obj_id, level, center``: the first object within each level's radius; an object stops at the last center that it needs."""
    o = _all(objs)
    value = o["obj_id"].to_numpy(), (metric.pack(o["obj"].tolist()) if len(o) else None), o["obj"].tolist(), np.array([float(geometry.w(i)) for i in range(1, levels + 1)])

    def run(v, rows):
        ids, store, raw, radii = v
        out = []
        for x in rows:
            q, found, lo = metric.one(raw[x]), np.full(len(radii), -1), 0
            while (found < 0).any() and lo <= x:  # an object is within any radius of itself
                d = metric.many(q, store, np.arange(lo, min(lo + STEP, len(ids))))
                for i in np.flatnonzero(found < 0):
                    hit = np.flatnonzero(d <= radii[i])
                    found[i] = lo + hit[0] if len(hit) else -1
                lo += STEP
            out += [(ids[x], i + 1, ids[c]) for i, c in enumerate(found) if c >= 0]
        return pd.DataFrame(out, columns=["obj_id", "level", "center"])

    return _each_row(objs.sparkSession, len(o), value, run, "obj_id long, level int, center long")


def pair_report(objs: DataFrame, coords: DataFrame, metric: Metric, p: str = "Linf") -> DataFrame:
    """``pairs, violations, distortion`` over all pairs, by the largest, mean (L1) or mean square (L2) difference of ``obj_id, coords``; distortion is infinite if different objects meet."""
    o = _all(objs.join(coords.select(F.col("obj_id").alias("_i"), "coords"), F.col("obj_id") == F.col("_i")), "coords")
    value = (metric.pack(o["obj"].tolist()) if len(o) else None), o["obj"].tolist(), np.array(o["coords"].tolist(), float)
    n = len(o)

    def run(v, rows):
        store, raw, c = v
        pairs, violations, worst = 0, 0, None
        for x in rows:
            d = metric.many(metric.one(raw[x]), store, np.arange(x + 1, n))
            gaps = np.abs(c[x + 1 :] - c[x])
            emb = gaps.max(axis=1) if p == "Linf" else gaps.mean(axis=1) if p == "L1" else np.sqrt((gaps * gaps).mean(axis=1))
            pairs, violations = pairs + len(d), violations + int((emb > d + 1e-9).sum())
            far = d > 0
            if far.any():
                with np.errstate(divide="ignore"):
                    top = float((d[far] / emb[far]).max())
                worst = top if worst is None else max(worst, top)
        return pd.DataFrame({"pairs": [pairs], "violations": [violations], "distortion": pd.array([worst], "Float64")})

    parts = _each_row(objs.sparkSession, n, value, run, "pairs long, violations long, distortion double")
    return parts.agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"), F.coalesce(F.sum("violations"), F.lit(0)).alias("violations"), F.max("distortion").alias("distortion"))


def set_coords(objs: DataFrame, ref_sets: DataFrame, metric: Metric) -> DataFrame:
    """``obj_id, set, coord``: the least distance to each set of ``set, p_obj``, minima over runs of the sets' sorted members."""
    o, s = _all(objs), ref_sets.toPandas().sort_values("set", kind="stable", ignore_index=True)
    sets, starts = np.unique(s["set"].to_numpy(), return_index=True)
    value = o["obj_id"].to_numpy(), o["obj"].tolist(), (metric.pack(s["p_obj"].tolist()) if len(s) else None), sets, starts, len(s)

    def run(v, rows):
        ids, raw, store, sets, starts, members = v
        out = [np.minimum.reduceat(metric.many(metric.one(raw[x]), store, np.arange(members)), starts) for x in rows]
        return pd.DataFrame({"obj_id": np.repeat(ids[list(rows)], len(sets)), "set": np.tile(sets, len(out)), "coord": np.concatenate(out)})

    return _each_row(objs.sparkSession, len(o), value, run, "obj_id long, set int, coord double")


def expected_distortion(objs: DataFrame, metric: Metric, trees: int = 3) -> DataFrame:
    """Mean and largest stretch of all pairs over random trees, beside the bound 96 ln n."""
    out = None
    for seed in range(trees):
        index = build_local(objs, metric, seed=100 + seed)
        s = searcher(index)
        n, height = len(s.ids), max((l for levs in s.levs.values() for l in levs if l < LEAF), default=1)

        def run(v, rows, n=n, height=height):
            total, pairs, top, low = 0.0, 0, None, None
            for x in rows:
                if x + 1 < n:
                    d = v.metric.many(measures._stored(v, x), v.store, np.arange(x + 1, n))
                    level = measures.common_levels(v, x)[x + 1 :]
                    t = 2 * v.geometry.w(level) * (2 - 2.0 ** (level - height)) / d
                    total, pairs = total + float(t.sum()), pairs + len(t)
                    top, low = max(top or 0.0, float(t.max())), min(np.inf if low is None else low, float(t.min()))
            return pd.DataFrame({"total": [total], "pairs": [pairs], "top": pd.array([top], "Float64"), "low": pd.array([low], "Float64")})

        parts = _each_row(objs.sparkSession, n, s, run, "total double, pairs long, top double, low double")
        row = parts.agg((F.sum("total") / F.sum("pairs")).alias("mean_stretch"), F.max("top").alias("max_stretch"), F.min("low").alias("low"))
        row = row.select(F.lit(seed).alias("tree"), "mean_stretch", "max_stretch", F.lit(measures.theory_stretch(n)).alias("bound"), (F.col("low") >= 1 - 1e-9).alias("dominates"))
        out = row if out is None else out.unionByName(row)
    return out
