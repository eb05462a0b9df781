"""Range search as a loop of joins: rules R1 to R4 and R6 as Column predicates, one level of the tree a round."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import LEAF
from ..functions import measures
from .search import searcher
from .tree import TreeIndex, _kept, build_local, child_edges, draw_beta


def frontier_range(index: TreeIndex, queries: DataFrame) -> DataFrame:
    """``query_id, obj_id, dist`` of ``query_id, q_obj, r``. Queries are broadcast; the tree stays a table."""
    g, m, slack = index.geometry, index.metric, index.metric.slack
    leaf = F.col("lev") == LEAF
    w = F.lit(g.top) * F.pow(F.lit(2.0), 1.0 - F.col("lev").cast("double"))
    root = (F.col("cp_id") == index.root_id) & (F.col("lev") == 1)
    radius = F.when(leaf, 0.0).when(root, F.greatest(w, F.lit(g.diameter))).otherwise(w)
    nodes = index.nodes().select("cp_id", "lev", "l", "r", radius.alias("radius"))
    objs = index.objects.select(F.col("obj_id").alias("_o"), F.col("obj").alias("cp_obj"), "leaf_pos")
    edges = child_edges(index).drop("l", "r")
    edges = edges.join(nodes.select(F.col("cp_id").alias("_c"), F.col("lev").alias("_l"), F.col("radius").alias("child_radius")), (F.col("child_cp") == F.col("_c")) & (F.col("child_lev") == F.col("_l"))).drop("_c", "_l")
    edges = _kept(edges.withColumnsRenamed({"cp_id": "_cp", "lev": "_lev"}))
    nodes = _kept(nodes.withColumnsRenamed({"cp_id": "_cp", "lev": "_lev", "r": "right"}))
    q = queries.select("query_id", "q_obj", F.col("r").cast("double").alias("reach"))
    first = index.centers.where(F.col("cp_id") == index.root_id).select("cp_id", F.col("levs")[0].alias("lev"), "cp_obj")
    open_ = q.join(first, how="cross").withColumn("d", m.expr(F.col("cp_obj"), F.col("q_obj"))).drop("cp_obj")
    whole, single = None, None
    d, reach = F.col("d"), F.col("reach")
    while True:
        open_ = _kept(open_.join(nodes, (F.col("cp_id") == F.col("_cp")) & (F.col("lev") == F.col("_lev"))).drop("_cp", "_lev"))
        if open_.isEmpty():
            break
        leaves = open_.where(leaf & (d <= reach)).select("query_id", F.col("cp_id").alias("obj_id"), F.col("d").alias("dist"))
        inside = ~leaf & (d + F.col("radius") <= reach - slack)
        taken = open_.where(inside).select("query_id", "q_obj", "l", "right")
        whole = taken if whole is None else whole.unionByName(taken)
        single = leaves if single is None else single.unionByName(leaves)
        go = open_.where(~leaf & ~inside & (d - F.col("radius") <= reach + slack)).drop("l", "right")
        step = go.join(edges, (F.col("cp_id") == F.col("_cp")) & (F.col("lev") == F.col("_lev")))
        same = step.where("child_cp = cp_id").select("query_id", "q_obj", "reach", F.col("child_cp").alias("cp_id"), F.col("child_lev").alias("lev"), "d")
        inner, away, small = F.lit(g.top) * F.pow(F.lit(2.0), -F.col("lev").cast("double")), F.col("dis2cp"), F.col("child_radius")
        low, high = F.greatest(inner, away - small), F.least(F.col("radius"), away + small)
        near = step.where((F.col("child_cp") != F.col("cp_id")) & (d - high <= reach + slack) & (low - d <= reach + slack))
        near = near.join(objs, F.col("child_cp") == F.col("_o")).withColumn("d", m.expr(F.col("cp_obj"), F.col("q_obj")))
        near = near.select("query_id", "q_obj", "reach", F.col("child_cp").alias("cp_id"), F.col("child_lev").alias("lev"), "d")
        open_ = same.unionByName(near)
    if whole is None:
        return queries.sparkSession.createDataFrame([], "query_id long, obj_id long, dist double")
    full = whole.join(objs, (F.col("leaf_pos") >= F.col("l")) & (F.col("leaf_pos") < F.col("right")))
    return full.select("query_id", F.col("_o").alias("obj_id"), m.expr(F.col("cp_obj"), F.col("q_obj")).alias("dist")).unionByName(single)


def node_distortion(index: TreeIndex, limit: int = 16) -> DataFrame:
    """``cp_id, lev, n, distortion`` of nodes with at most ``limit`` objects: the largest tree distance over true distance of a pair below; null above."""
    searcher(index)
    sent = index.stats["sent"]

    def run(batches):
        s = sent.value
        height = max((l for levs in s.levs.values() for l in levs if l < LEAF), default=1)
        for b in batches:
            out = []
            for lo, hi in zip(b["l"], b["r"], strict=True):
                worst = None
                if 2 <= hi - lo <= limit:
                    rows, worst = np.arange(lo, hi), 0.0
                    for x in rows[:-1]:
                        later = rows[rows > x]
                        d = s.metric.many(measures._stored(s, x), s.store, later)
                        level = measures.common_levels(s, int(x))[later]
                        worst = max(worst, float((2 * s.geometry.w(level) * (2 - 2.0 ** (level - height)) / d).max()))
                out.append(worst)
            yield pd.DataFrame({"cp_id": b["cp_id"], "lev": b["lev"], "n": b["r"] - b["l"], "distortion": pd.array(out, "Float64")})

    return index.nodes().where(F.col("lev") < LEAF).select("cp_id", "lev", "l", "r").mapInPandas(run, "cp_id long, lev int, n long, distortion double")


def expected_distortion(objs: DataFrame, metric, trees: int = 3) -> pd.DataFrame:
    """Mean stretch of pairs over random trees, beside the bound 96 ln n."""
    rows = []
    for seed in range(trees):
        s = searcher(build_local(objs, metric, seed=100 + seed))
        height = max((l for levs in s.levs.values() for l in levs if l < LEAF), default=1)
        ratios = []
        for x in range(len(s.ids) - 1):
            later = np.arange(x + 1, len(s.ids))
            d = s.metric.many(measures._stored(s, x), s.store, later)
            level = measures.common_levels(s, x)[later]
            ratios.append(2 * s.geometry.w(level) * (2 - 2.0 ** (level - height)) / d)
        flat = np.concatenate(ratios)
        rows.append((seed, float(flat.mean()), float(flat.max()), measures.theory_stretch(len(s.ids)), bool((flat >= 1 - 1e-9).all())))
    return pd.DataFrame(rows, columns=["tree", "mean_stretch", "max_stretch", "bound", "dominates"])


def beta_costs(objs: DataFrame, metric, betas=(0.5, 0.625, 0.75, 0.875, 1.0), sample: int = 500) -> pd.DataFrame:
    """Comparisons while building on the first objects, for each beta; the least is the best choice."""
    first = _kept(objs.orderBy("prio", "obj_id").limit(sample))
    rows = [(b, int(measures.trace_stats(build_local(first, metric, beta=b).objects).first()["total"] or 0)) for b in betas]
    return pd.DataFrame(rows, columns=["beta", "comparisons"])


def choose_beta(objs: DataFrame, metric, seed: int = 0) -> float:
    t = beta_costs(objs, metric)
    return float(t.sort_values(["comparisons", "beta"])["beta"].iloc[0]) if len(t) else draw_beta(seed)
