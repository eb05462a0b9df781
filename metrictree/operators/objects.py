"""Distinct objects with priorities."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.fixtures import md5_number


def prepare(objs: DataFrame, priority: str = "md5", seed: int = 0) -> DataFrame:
    """``obj_id, obj, prio, members``: equal objects become one, with the smallest id; null objects and ids go. Rows with a ``key`` are equal by it.

    prio is a uniform random order that depends on the id alone: md5 where another engine must agree, else xxhash64 of the seed.
    """
    d, members = objs.where(F.col("obj").isNotNull() & F.col("id").isNotNull()), F.sort_array(F.collect_list("id")).alias("members")
    d = d.groupBy("key").agg(members, F.min_by("obj", "id").alias("obj")) if "key" in objs.columns else d.groupBy("obj").agg(members)
    d = d.select(F.col("members")[0].alias("obj_id"), "obj", "members")
    prio = md5_number(F.col("obj_id").cast("string")) if priority == "md5" else F.shiftrightunsigned(F.xxhash64(F.lit(seed), "obj_id"), 4)
    return d.withColumn("prio", prio.cast("bigint")).select("obj_id", "obj", "prio", "members")


def expand_members(answers: DataFrame, objs: DataFrame) -> DataFrame:
    """Answers for every id that shares an object."""
    m = objs.select(F.col("obj_id").alias("_o"), F.explode("members").alias("member"))
    return answers.join(m, F.col("obj_id") == F.col("_o")).drop("_o", "obj_id").withColumnRenamed("member", "obj_id")
