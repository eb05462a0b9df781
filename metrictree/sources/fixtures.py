"""Object sets and query sets of the experiments, read from the given tables with pruned columns."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.runs import packed, same_set

#: The six sequences of the worked example.
DNA = ("AGCAGCT", "GCAGAGAG", "AGCAGC", "CGCAGA", "GCAGC", "AGAGAG")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def dna6(spark: SparkSession, sf_dir: str = "") -> DataFrame:
    return spark.createDataFrame(list(enumerate(DNA)), "id long, obj string")


def vectors(spark: SparkSession, sf_dir: str, dims: int = 64) -> DataFrame:
    v = F.col("embedding").cast("array<double>")
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), (v if dims >= 64 else F.slice(v, 1, dims)).alias("obj"))


def words(spark: SparkSession, sf_dir: str, lang: str) -> DataFrame:
    """Distinct lower-case ASCII words; the id is the first 15 hex digits of the word's md5."""
    d = table(spark, sf_dir, "documents").where(F.col("lang") == lang).select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("obj"))
    return d.distinct().select(md5_number(F.col("obj")).alias("id"), "obj")


def md5_number(text: Column, digits: int = 15) -> Column:
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("bigint")


def bits48(spark: SparkSession, sf_dir: str) -> DataFrame:
    key = F.col("o_orderkey")
    return table(spark, sf_dir, "orders").select(key.alias("id"), md5_number(key.cast("string"), 12).alias("obj"))


def bitstr48(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bits48(spark, sf_dir).select("id", F.lpad(F.bin("obj"), 48, "0").alias("obj"))


def num2(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, y = F.col("l_quantity").cast("double"), F.round(100 * F.col("l_discount")).cast("double")
    d = table(spark, sf_dir, "lineitem").select(x.alias("x"), y.alias("y")).distinct()
    return d.select((F.col("x") * 1000 + F.col("y")).cast("long").alias("id"), F.array("x", "y").alias("obj"))


def bal1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), F.col("c_acctbal").cast("double").alias("obj"))


def shingles(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))
    grams = F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: F.array_join(F.slice("w", i, F.lit(3)), " "))
    d = table(spark, sf_dir, "documents").select("doc_id", w.alias("w")).where(F.size("w") >= 3)
    return d.select(F.col("doc_id").alias("id"), F.array_sort(F.array_distinct(grams)).alias("obj"))


def shingle_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``id, obj, key``: as ``shingles``, by the words of each document, packed; rows of equal key have equal sets."""

    def pack(batches):
        for b in batches:
            out = []
            for i, text in zip(b["id"], b["text"], strict=True):
                w = text.split(" ")
                if len(w) >= 3:
                    out.append((i, packed(text), same_set(w)))
            yield pd.DataFrame(out, columns=["id", "obj", "key"])

    text = F.trim(F.regexp_replace(F.lower("text"), "[^a-z]+", " "))
    d = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), text.alias("text"))
    return d.where("id is not null and text is not null").mapInPandas(pack, "id long, obj binary, key binary")


def events2(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("double")
    return table(spark, sf_dir, "events").select(F.col("event_id").alias("id"), "ts", "user_id", F.array(F.col("value").cast("double"), F.coalesce(k, F.lit(0.0))).alias("obj"))


def sampled_queries(objs: DataFrame, n: int) -> DataFrame:
    """``query_id, q_obj``: the n objects whose ids have the least md5; a top-n, not a sort of everything."""
    return objs.select(F.col("obj_id").alias("query_id"), F.col("obj").alias("q_obj")).orderBy(F.md5(F.col("query_id").cast("string")), "query_id").limit(n)
