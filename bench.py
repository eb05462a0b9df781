"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (HERE, os.environ.get("PYTHONPATH")) if x)

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from metrictree import queries as q
    from metrictree.operators import rings, scan, search, tree
    from metrictree.sources import fixtures

    seconds: dict[str, float] = {}
    ratios: dict[str, float] = {}

    def took(name, make):
        start = time.time()
        out = make()
        seconds[name] = round(time.time() - start, 3)
        return out

    def done(df):
        df.write.format("noop").mode("overwrite").save()

    for name, share, k in (("vec4", 0.08, 20), ("words_es", 0.16, 20), ("num2", 0.08, 20)):
        objs = q.objects(spark, sf_dir, name)
        metric, n = q.SETS[name][1], objs.count()
        asked = fixtures.sampled_queries(objs, 50).cache()
        index = took(f"{name}_build", lambda objs=objs, metric=metric: tree.build_local(objs, metric, seed=7))
        search.searcher(index)
        top = scan.max_distance(objs, asked, metric).first()[0]
        r, kq = asked.withColumn("r", F.lit(share * top)), asked.withColumn("k", F.lit(k))
        took(f"{name}_scan_range", lambda: done(scan.scan_range(objs, r, metric)))
        took(f"{name}_tree_range", lambda: done(search.range_search(index, r)))
        took(f"{name}_scan_knn", lambda: done(scan.scan_knn(objs, kq, metric)))
        took(f"{name}_tree_knn", lambda: done(search.knn_search(index, kq)))
        for label, raw in (("range", search.range_raw(index, r)), ("knn", search.knn_raw(index, kq)), ("range_mtree_rules", search.range_raw(index, r, search.MTREE))):
            ratios[f"{name}_{label}_scan_over_tree_distances"] = round(n / max(1.0, search.costs(raw).agg(F.avg("n_dist")).first()[0]), 2)
        ring = took(f"{name}_rings_build", lambda objs=objs, metric=metric: rings.build_rings(objs, metric, 512, seed=7))
        took(f"{name}_rings_range", lambda: done(rings.rings_range(ring, r)))
    bits = q.objects(spark, sf_dir, "bits48")
    ring = took("bits48_rings_build", lambda: rings.build_rings(bits, q.SETS["bits48"][1], 512, seed=7))
    asked = fixtures.sampled_queries(bits, 50).withColumn("r", F.lit(8.0))
    took("bits48_rings_range", lambda: done(rings.rings_range(ring, asked)))
    took("bits48_scan_range", lambda: done(scan.scan_range(bits, asked, q.SETS["bits48"][1])))
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "distance_ratios": ratios, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
