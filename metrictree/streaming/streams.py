"""Streams of queries against a static index, and windowed counts of matches."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.metrics import Metric


def file_stream(spark: SparkSession, path: str, schema, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def match_stream(stream: DataFrame, objs: DataFrame, metric: Metric, radius: float) -> DataFrame:
    """Each event with the objects within a radius: a stream-static join against a broadcast set (its size is the caller's bound)."""
    near = metric.expr(F.col("obj"), F.col("q_obj"))
    return stream.join(F.broadcast(objs.select("obj_id", "obj")), near <= radius).select("query_id", "ts", "user_id", "obj_id", near.alias("dist"))


def tumbling(matches: DataFrame, width: str, late: str = "1 hour") -> DataFrame:
    return _counts(matches.withWatermark("ts", late), F.window("ts", width))


def sliding(matches: DataFrame, width: str, step: str, late: str = "1 hour") -> DataFrame:
    return _counts(matches.withWatermark("ts", late), F.window("ts", width, step))


def sessions(matches: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    return matches.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def _counts(matches: DataFrame, window) -> DataFrame:
    return matches.groupBy(window.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def run_once(stream: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Runs over what is there and returns the rows written; state and output lie in a folder that all executors share."""
    spark = stream.sparkSession

    def put(batch: DataFrame, _: int) -> None:
        batch.write.mode("append").parquet(f"{folder}/out")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    return spark.read.schema(stream.schema).parquet(f"{folder}/out")


def first_seen(stream: DataFrame, key: str, late: str = "1 hour") -> DataFrame:
    """A row for each key that arrives again within the watermark; state older than that is given up. Times at or before 1970 count as late."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def nearest_before(stream: DataFrame, m: int, metric: Metric) -> DataFrame:
    """``query_id, user_id, nearest, dist``: each event with the nearest of its user's m events before it, kept as state of the user.

    Events of a micro-batch are taken in order of time and id; an event that comes in a later batch counts as later. The first event of a
    user has nulls. State holds m vectors a user, which must be of one length.
    """

    def step(key, batches, state):
        ids, objs = [], []
        if state.exists:
            ids, flat = (list(x) for x in state.get)
            width = len(flat) // max(len(ids), 1)
            objs = [flat[i * width : (i + 1) * width] for i in range(len(ids))]
        out = []
        for row in pd.concat(list(batches)).sort_values(["ts", "query_id"]).itertuples(index=False):
            best = None
            if ids:
                d = metric.many(metric.one(row.q_obj), metric.pack(objs), np.arange(len(ids)))
                best = min(zip(d.tolist(), ids, strict=True))
            out.append((row.query_id, key[0], best and best[1], best and best[0]))
            ids, objs = [*ids, int(row.query_id)][-m:], [*objs, [float(x) for x in row.q_obj]][-m:]
        state.update((ids, [x for o in objs for x in o]))
        frame = pd.DataFrame(out, columns=["query_id", "user_id", "nearest", "dist"])
        yield frame.astype({"nearest": "Int64", "dist": "float64"})

    return stream.groupBy("user_id").applyInPandasWithState(step, "query_id long, user_id long, nearest long, dist double", "ids array<long>, flat array<double>", "append", "NoTimeout")


def nearest_previous(events: DataFrame, m: int, distance: Callable) -> DataFrame:
    """Each event with the nearest of its user's m events before it, by windows over user and time (batch form)."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-m, -1)
    held = events.withColumn("_before", F.collect_list(F.struct("event_id", "obj")).over(w))
    scored = F.transform("_before", lambda b: F.struct(distance(F.col("obj"), b["obj"]).alias("dist"), b["event_id"].alias("event_id")))
    return held.withColumn("_best", F.array_min(scored)).select("event_id", "user_id", "ts", F.col("_best.event_id").alias("nearest"), F.col("_best.dist").alias("dist"))
