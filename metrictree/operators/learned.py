"""A learned first radius for nearest-neighbour search: a regression guesses the query's leaf; the first node above it with k objects
gives a radius that holds k objects, whatever the guess."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.evaluation import RegressionEvaluator
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.regression import GBTRegressor, LinearRegression, RandomForestRegressor
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .lipschitz import pivot_coords
from .search import searcher
from .tree import TreeIndex

#: Rows that the regression is fitted on, at most about.
FIT_ROWS = 1_000_000


@dataclass
class PositionModel:
    pivots: DataFrame
    model: PipelineModel | None
    m: int
    n: int


def top_cover_pivots(index: TreeIndex, m: int = 15) -> DataFrame:
    """``pivot, p_obj, p_id``: the m centers that hold most objects over all their levels."""
    held = F.aggregate(F.transform("rs", lambda r: (r - F.col("l")).cast("long")), F.lit(0).cast("long"), lambda s, x: s + x)
    top = index.centers.select(F.col("cp_id").alias("p_id"), F.col("cp_obj").alias("p_obj"), held.alias("held")).orderBy(F.desc("held"), "p_id").limit(m)
    ordered = top.agg(F.sort_array(F.collect_list(F.struct((-F.col("held")).alias("h"), "p_id", "p_obj"))).alias("a"))
    return ordered.select(F.posexplode("a").alias("pivot", "x")).select("pivot", "x.p_obj", "x.p_id").cache()


def position_features(index: TreeIndex, pivots: DataFrame) -> DataFrame:
    """``obj_id, leaf_pos, coords``."""
    return pivot_coords(index.objects.select("obj_id", "obj", "leaf_pos"), pivots, index.metric).select("obj_id", "leaf_pos", "coords")


def _columns(frame: DataFrame, m: int) -> DataFrame:
    return frame.select("*", *[F.col("coords")[i].alias(f"f{i}") for i in range(m)])


def fit_position_model(index: TreeIndex, m: int = 15, model: str = "gbt", seed: int = 1) -> PositionModel:
    pivots = top_cover_pivots(index, m)
    found, n = pivots.count(), index.objects.count()
    if model == "nearest":
        return PositionModel(pivots.join(index.objects.select("obj_id", "leaf_pos"), F.col("p_id") == F.col("obj_id")).select("pivot", "p_obj", "p_id", "leaf_pos").cache(), None, found, n)
    rows = _columns(position_features(index, pivots), found).withColumn("label", F.col("leaf_pos").cast("double"))
    rows = rows.where(F.pmod(F.xxhash64("obj_id"), F.lit(1 << 20)) < min(1.0, FIT_ROWS / max(n, 1)) * (1 << 20))
    regressor = {"gbt": lambda: GBTRegressor(maxIter=20, maxDepth=5, seed=seed), "linear": LinearRegression, "forest": lambda: RandomForestRegressor(seed=seed)}[model]()
    return PositionModel(pivots, Pipeline(stages=[VectorAssembler(inputCols=[f"f{i}" for i in range(found)], outputCol="features"), regressor]).fit(rows), found, n)


def predict_positions(index: TreeIndex, model: PositionModel, queries: DataFrame) -> DataFrame:
    """The queries with ``position``, within the leaves."""
    q = pivot_coords(queries, model.pivots, index.metric, "query_id", "q_obj")
    if model.model is None:
        spots = model.pivots.agg(F.sort_array(F.collect_list(F.struct("pivot", "leaf_pos"))).alias("_s"))
        q = q.join(F.broadcast(spots), how="cross").withColumn("prediction", F.get("_s", (F.array_position("coords", F.array_min("coords")) - 1).cast("int"))["leaf_pos"].cast("double")).drop("_s")
    else:
        q = model.model.transform(_columns(q, model.m)).drop("features", *[f"f{i}" for i in range(model.m)])
    return q.withColumn("position", F.greatest(F.lit(0), F.least(F.lit(model.n - 1), F.round("prediction").cast("long")))).drop("coords", "prediction")


def initial_radius(index: TreeIndex, model: PositionModel, queries: DataFrame) -> DataFrame:
    """The queries (``query_id, q_obj, k``) with ``position`` and ``r0``, a radius that holds k objects."""
    placed = predict_positions(index, model, queries)
    searcher(index)
    sent = index.stats["sent"]

    def climb(batches):
        s = sent.value
        for b in batches:
            r = []
            for q, k, at in zip(b["q_obj"], b["k"], b["position"], strict=True):
                c, i = s.climb(int(at), min(int(k), len(s.ids)))
                d = float(s.metric.many(s.metric.one(q), s.store, np.array([c]))[0])
                r.append(d + s._radius(c, i) + s.metric.slack)
            yield b.assign(r0=np.array(r, float))

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in placed.schema.fields)
    return placed.mapInPandas(climb, fields + ", r0 double")


def position_error(index: TreeIndex, model: PositionModel) -> pd.DataFrame:
    """RMSE and MAE of the predicted leaf positions."""
    q = index.objects.select(F.col("obj_id").alias("query_id"), F.col("obj").alias("q_obj"), "leaf_pos")
    p = predict_positions(index, model, q).select(F.col("position").cast("double").alias("prediction"), F.col("leaf_pos").cast("double").alias("label"))
    return pd.DataFrame({k: [RegressionEvaluator(metricName=k).evaluate(p)] for k in ("rmse", "mae")})
