"""Search from SQL: table functions over a built index."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..operators.search import searcher
from ..operators.tree import TreeIndex


def register(spark: SparkSession, name: str, index: TreeIndex, obj_type: str) -> None:
    """``{name}_range(query, radius)`` and ``{name}_knn(query, k)`` give ``obj_id, dist``."""
    searcher(index)
    sent = index.stats["sent"]

    class Range:
        def eval(self, query, radius):
            s = sent.value
            q = s.metric.one(query)
            intervals, single, dist, _ = s.range(q, float(radius))
            yield from zip(s.ids[single].tolist(), dist.tolist(), strict=True)
            import numpy as np

            for lo, hi in intervals:
                rows = np.arange(lo, hi)
                yield from zip(s.ids[rows].tolist(), s.metric.many(q, s.store, rows).tolist(), strict=True)

    class Nearest:
        def eval(self, query, k):
            s = sent.value
            rows, dist, _ = s.knn(s.metric.one(query), int(k))
            yield from zip(s.ids[rows].tolist(), dist.tolist(), strict=True)

    spark.udtf.register(f"{name}_range", udtf(Range, returnType="obj_id bigint, dist double"))
    spark.udtf.register(f"{name}_knn", udtf(Nearest, returnType="obj_id bigint, dist double"))
