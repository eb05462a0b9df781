"""Connected components of a table of links, by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut

ROWS_A_PART = 100_000


def components(links: DataFrame) -> DataFrame:
    """``node long, root long`` for each node of ``a long, b long``; root is the smallest node that is reachable.

    Minima are aggregated before the shuffle, and the joins are ordinary ones that Spark can split, so a node with
    very many links does no harm. Loops and nulls are left out; an empty table gives an empty result.
    """
    ok = links.where(F.col("a") != F.col("b"))
    e = cut(ok.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    sign = lambda x: x.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    last = sign(e)
    # the table never gets more rows, so a small one stays in few files
    few = -(-last[0] // ROWS_A_PART)
    small = lambda x: x.coalesce(few) if 0 < few < x.sparkSession.sparkContext.defaultParallelism else x
    e = small(e)
    while last[0]:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("x"), F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, F.col("u") == F.col("x")).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = cut(small(large))
        low = large.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "x")
        moved = large.join(low, F.col("u") == F.col("x")).where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = cut(small(moved.unionByName(low.select(F.col("x").alias("u"), F.col("m").alias("v"))).distinct()))
        now = sign(e)
        if now == last:
            break
        last = now
    roots = e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)


def local_roots(n: int, a, b):
    """Smallest index reachable from each of n indices over the pairs (a[i], b[i]); numpy, pointer jumping."""
    import numpy as np

    root = np.arange(n)
    while True:
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        new = np.minimum(new, new[new])
        new = np.minimum(new, new[root])
        if (new == root).all():
            return root
        root = new
