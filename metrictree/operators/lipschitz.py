"""Embeddings by distances to reference sets, and filter-and-refine search on them; Column expressions throughout."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.metrics import Metric


def random_pivots(objs: DataFrame, m: int) -> DataFrame:
    """``pivot, p_obj``: the first m objects in order of priority."""
    w = Window.orderBy("prio", "obj_id")
    return objs.orderBy("prio", "obj_id").limit(m).select((F.row_number().over(w) - 1).alias("pivot"), F.col("obj").alias("p_obj"), F.col("obj_id").alias("p_id"))


def pick_pivots(far: np.ndarray, m: int, how: str = "hfi", pairs: int = 400) -> list[int]:
    """m rows of a matrix of distances: outliers, for 'hfi' those of four times as many that raise the pivot bounds of random pairs most."""
    n = len(far)
    out = [int(far[0].argmax())] if n else []
    while len(out) < min(n, 4 * m if how == "hfi" else m):
        out.append(int(far[out].min(axis=0).argmax()))
    if how != "hfi" or n < 2:
        return out[:m]
    rng = np.random.default_rng(1)
    a, b = rng.integers(0, n, pairs), rng.integers(0, n, pairs)
    true = far[a, b] + (a == b)
    chosen, bound = [], np.zeros(pairs)
    for _ in range(min(m, len(out))):
        gains = {c: (np.maximum(bound, np.abs(far[c, a] - far[c, b])) / true).mean() for c in dict.fromkeys(out) if c not in chosen}
        if not gains:
            break
        best = max(gains, key=lambda c: (gains[c], -c))
        chosen.append(best)
        bound = np.maximum(bound, np.abs(far[best, a] - far[best, b]))
    return chosen


def select_pivots(objs: DataFrame, m: int, metric: Metric, how: str = "hfi", sample: int = 200, pairs: int = 400) -> DataFrame:
    """Pivots chosen on a sample of the first objects: 'random', 'farthest', or 'hfi' (outliers first, then the one whose bounds come nearest to true distances)."""
    if how == "random":
        return random_pivots(objs, m)
    rows = objs.orderBy("prio", "obj_id").limit(sample).select("obj_id", "obj").toPandas()  # bounded by the parameter
    store, n = metric.pack(rows["obj"].tolist()), len(rows)
    far = np.array([metric.many(metric.one(o), store, np.arange(n)) for o in rows["obj"]]).reshape(n, n)
    out = pick_pivots(far, m, how, pairs)
    spark = objs.sparkSession
    schema = f"pivot int, p_obj {objs.schema['obj'].dataType.simpleString()}, p_id long"
    plain = [x.tolist() if isinstance(x, (np.ndarray, np.generic)) else x for x in rows["obj"]]
    return spark.createDataFrame([(i, plain[c], int(rows["obj_id"].iloc[c])) for i, c in enumerate(out[:m])], schema)


def pivot_coords(objs: DataFrame, pivots: DataFrame, metric: Metric, id_col: str = "obj_id", obj_col: str = "obj") -> DataFrame:
    """The rows with ``coords array<double>``: distances to each pivot. Pivots are few (a parameter) and broadcast as one row."""
    row = pivots.agg(F.sort_array(F.collect_list(F.struct("pivot", "p_obj"))).alias("_pivots"))
    return objs.join(F.broadcast(row), how="cross").withColumn("coords", F.transform("_pivots", lambda p: metric.expr(F.col(obj_col), p["p_obj"]))).drop("_pivots")


def log_squared_sets(objs: DataFrame, n: int | None = None) -> DataFrame:
    """``set, p_obj``: ceil(log2 n) sets of 2**j objects for each j below ceil(log2 n), drawn by md5."""
    n = objs.count() if n is None else n
    side = max(1, math.ceil(math.log2(max(n, 2))))
    sets = objs.sparkSession.range(side * side).select(F.col("id").cast("int").alias("set"), F.least(F.pow(F.lit(2.0), F.floor(F.col("id") / side)), F.lit(float(n))).cast("long").alias("size"))
    drawn = objs.select("obj_id", "obj").join(F.broadcast(sets), how="cross").withColumn("draw", F.md5(F.concat_ws("-", F.col("set").cast("string"), F.col("obj_id").cast("string"))))
    # a set of expected size: objects whose draw falls below size / n
    draw = F.conv(F.substring("draw", 1, 13), 16, 10).cast("double") / F.lit(float(16**13))
    rank = F.row_number().over(Window.partitionBy("set").orderBy("draw"))
    return drawn.where((draw < F.col("size") * 1.0 / n)).select("set", F.col("obj").alias("p_obj")).unionByName(drawn.where("size = 1").withColumn("rank", rank).where("rank = 1").select("set", F.col("obj").alias("p_obj"))).distinct()


def lipschitz_coords(objs: DataFrame, ref_sets: DataFrame, metric: Metric, c: float = 1.0) -> DataFrame:
    """``obj_id, set, coord``: c times the smallest distance to each reference set; aggregated before the shuffle."""
    pairs = objs.select("obj_id", "obj").join(F.broadcast(ref_sets), how="cross")
    return pairs.groupBy("obj_id", "set").agg((F.lit(c) * F.min(metric.expr(F.col("obj"), F.col("p_obj")))).alias("coord"))


def coord_dist(a: Column, b: Column, p: str = "Linf") -> Column:
    """Distance of coordinates, scaled so that it never exceeds the true one: 1 for Linf, 1/m for L1, m**-0.5 for L2."""
    gaps = F.zip_with(a, b, lambda x, y: F.abs(x - y))
    if p == "Linf":
        return F.array_max(gaps)
    total = F.aggregate(F.transform(gaps, lambda x: x if p == "L1" else x * x), F.lit(0.0), lambda s, x: s + x)
    return total / F.size(a) if p == "L1" else F.sqrt(total / F.size(a))


def pair_table(objs: DataFrame, coords: DataFrame, metric: Metric, p: str = "Linf") -> DataFrame:
    """``a, b, dist, emb`` of all pairs of a small set."""
    x = objs.select("obj_id", "obj").join(coords.select(F.col("obj_id").alias("_i"), "coords"), F.col("obj_id") == F.col("_i")).drop("_i")
    y = x.select(F.col("obj_id").alias("b"), F.col("obj").alias("obj2"), F.col("coords").alias("coords2"))
    pairs = x.join(y, F.col("obj_id") < F.col("b"))
    return pairs.select(F.col("obj_id").alias("a"), "b", metric.expr(F.col("obj"), F.col("obj2")).alias("dist"), coord_dist(F.col("coords"), F.col("coords2"), p).alias("emb"))


def contraction_report(pairs: DataFrame) -> DataFrame:
    return pairs.agg(F.count("*").alias("pairs"), F.count_if(F.col("emb") > F.col("dist") + 1e-9).alias("violations"))


def distortion(pairs: DataFrame) -> DataFrame:
    """Largest true / embedded distance; infinite if different objects meet."""
    ratio = F.when(F.col("emb") > 0, F.col("dist") / F.col("emb")).otherwise(F.lit(float("inf")))
    return pairs.where("dist > 0").agg(F.max(ratio).alias("distortion"))


class PivotTable:
    """Coordinates as columns c0..: bounds of each query are plain comparisons, which reach row groups when the table is stored sorted."""

    def __init__(self, objs: DataFrame, metric: Metric, m: int = 5, how: str = "hfi"):
        self.metric, self.pivots = metric, select_pivots(objs, m, metric, how).cache()
        self.m = self.pivots.count()
        t = pivot_coords(objs.select("obj_id", "obj"), self.pivots, metric)
        self.table = t.select("obj_id", "obj", *[F.col("coords")[i].alias(f"c{i}") for i in range(self.m)])

    def candidates(self, queries: DataFrame) -> DataFrame:
        q = pivot_coords(queries, self.pivots, self.metric, "query_id", "q_obj")
        on = F.lit(True)
        for i in range(self.m):
            on &= F.col(f"c{i}").between(F.col("coords")[i] - F.col("r") - self.metric.slack, F.col("coords")[i] + F.col("r") + self.metric.slack)
        return self.table.join(F.broadcast(q), on)

    def range(self, queries: DataFrame) -> DataFrame:
        return self.candidates(queries).withColumn("dist", self.metric.expr(F.col("obj"), F.col("q_obj"))).where("dist <= r").select("query_id", "obj_id", "dist")

    def knn(self, queries: DataFrame) -> DataFrame:
        """Two phases: the k objects with the least lower bounds give a radius, then a range with it."""
        q = pivot_coords(queries, self.pivots, self.metric, "query_id", "q_obj")
        low = F.greatest(*[F.abs(F.col(f"c{i}") - F.col("coords")[i]) for i in range(self.m)], F.lit(0.0))
        first = self.table.join(F.broadcast(q), how="cross").withColumn("low", low)
        w = Window.partitionBy("query_id").orderBy("low", "obj_id")
        first = first.withColumn("n", F.row_number().over(w)).where("n <= k")
        radius = first.groupBy("query_id").agg(F.max(self.metric.expr(F.col("obj"), F.col("q_obj"))).alias("r")).withColumnRenamed("query_id", "_q")
        ranged = queries.join(radius, F.col("query_id") == F.col("_q")).drop("_q")
        top = Window.partitionBy("query_id").orderBy("dist", "obj_id")
        near = self.range(ranged).join(F.broadcast(queries.select(F.col("query_id").alias("_q"), "k")), F.col("query_id") == F.col("_q"))
        return near.withColumn("rank", F.row_number().over(top)).where("rank <= k").select("query_id", "obj_id", "dist", "rank")


def pca_coords(objs: DataFrame, m: int) -> DataFrame:
    """Euclidean only: the first m principal components."""
    from pyspark.ml.feature import PCA
    from pyspark.ml.functions import array_to_vector, vector_to_array

    v = objs.withColumn("_v", array_to_vector("obj"))
    return PCA(k=m, inputCol="_v", outputCol="_p").fit(v).transform(v).withColumn("coords", vector_to_array("_p")).drop("_v", "_p")
