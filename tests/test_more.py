"""Bounded edit distance, contractive search, appending, pivots, streams: against brute force on small sets."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from metrictree.functions import measures
from metrictree.functions.geometry import LEAF
from metrictree.functions.metrics import ANGULAR, EDIT, L2
from metrictree.operators import baselines, contractive, lipschitz, rings, scan, search, tree
from metrictree.operators.objects import prepare
from metrictree.sources import fixtures
from metrictree.streaming import streams


def key(df):
    return sorted((r["query_id"], r["obj_id"], round(r["dist"], 6)) for r in df.select("query_id", "obj_id", "dist").collect())


@pytest.fixture(scope="module")
def points(spark, small):
    objs = tree._kept(prepare(fixtures.vectors(spark, small, 2)))
    return objs, tree.build_local(objs, L2, seed=3)


def test_bounded_edit_distance_equals_the_whole_one_up_to_its_limit():
    rng = np.random.default_rng(5)
    texts = ["".join(rng.choice(list("abc"), rng.integers(0, 14))) for _ in range(400)] + ["", "abcabcabcabcabcabc"]
    store, rows = EDIT.pack(texts), np.arange(len(texts))
    for q in ("", "abcab", "cccccccccccc", texts[7]):
        full = EDIT.many(EDIT.one(q), store, rows)
        for limit in (0.0, 1.0, 2.5, 6.0, np.inf):
            got = EDIT.within(EDIT.one(q), store, rows, limit)
            assert (got[full <= limit] == full[full <= limit]).all() and (got[full > limit] > limit).all()
        assert len(EDIT.within(EDIT.one(q), store, rows[:0], 3.0)) == 0


def test_contractive_search_is_exact_for_indexed_queries(points):
    objs, ix = points
    s = search.searcher(ix)
    stretch = measures.tree_stretch(s)
    q = fixtures.sampled_queries(objs, 6)
    for col, value, truth in (("r", 0.1, scan.scan_range), ("k", 7, scan.scan_knn)):
        asked = q.withColumn(col, F.lit(value))
        raw = contractive.contractive_raw(ix, asked, stretch)
        assert key(raw.where("obj_id is not null")) == key(truth(objs, asked, L2))
        assert raw.where("obj_id is null").count() == 6


def test_an_indexed_query_is_routed_to_its_own_leaf(points):
    s = search.searcher(points[1])
    for row in range(0, len(s.ids), 37):
        levels, own = contractive.levels_of(s, s.store[row], search.Cost()), measures.common_levels(s, row)
        assert levels[row] == LEAF
        rest = np.arange(len(s.ids)) != row
        assert (levels[rest] == own[rest]).all()


def test_contractive_search_of_null_and_ragged_queries(spark, points):
    q = spark.createDataFrame([(1, None, 3), (2, [1.0], 3), (3, [0.0, 0.0], 0)], "query_id long, q_obj array<double>, k int")
    assert contractive.contractive_raw(points[1], q, 10.0).where("obj_id is not null").count() == 0


def test_appended_rings_answer_like_a_scan(spark, small):
    objs = tree._kept(prepare(fixtures.words(spark, small, "fr")))
    ix = rings.build_rings(objs.where("obj_id % 3 = 0"), EDIT, 100, seed=1)
    far = spark.createDataFrame([(-1, "z" * 60), (-2, None)], "obj_id long, obj string")  # beyond the root's radius, and a null
    more = objs.where("obj_id % 3 <> 0").select("obj_id", "obj").unionByName(far)
    both = rings.append_objects(ix, more)
    whole = objs.select("obj_id", "obj").unionByName(far.where("obj is not null"))
    q = fixtures.sampled_queries(objs, 4).unionByName(far.where("obj is not null").select(F.col("obj_id").alias("query_id"), F.col("obj").alias("q_obj")))
    assert key(rings.rings_range(both, q.withColumn("r", F.lit(2.0)))) == key(scan.scan_range(whole, q.withColumn("r", F.lit(2.0)), EDIT))
    for k in (3, 150):  # more than the sample holds, too
        asked = q.withColumn("k", F.lit(k))
        assert key(rings.rings_knn(both, asked)) == key(scan.scan_knn(whole, asked, EDIT))


def test_nothing_is_appended_to_an_empty_index(spark):
    empty = prepare(spark.createDataFrame([], "id long, obj string"))
    with pytest.raises(Exception):
        rings.append_objects(rings.build_rings(empty, EDIT, 10), empty)


def test_families_take_the_same_pivots_as_the_table(points):
    objs, _ = points
    ids = [r["p_id"] for r in lipschitz.select_pivots(objs, 4, L2).orderBy("pivot").collect()]
    for name in ("ring_buckets", "pivot_key", "pivot_key_learned"):
        f = baselines.Family(objs, L2, name).index
        assert f.ids[f.pivots].tolist() == ids


def test_build_report_of_a_family(points):
    seconds, n_dist, size = baselines.Family(points[0], L2, "cluster_list").built()
    assert seconds >= 0 and n_dist > 0 and size > 0


def test_angles_equal_brute_force(spark, small):
    objs = tree._kept(prepare(fixtures.vectors(spark, small, 4)))
    q = fixtures.sampled_queries(objs, 4).withColumn("r", F.lit(0.4))
    assert key(search.range_search(tree.build_local(objs, ANGULAR, seed=2), q)) == key(scan.scan_range(objs, q, ANGULAR))


def test_state_lasts_over_micro_batches(spark, tmp_path):
    schema = "query_id long, ts timestamp, user_id long, q_obj array<double>"
    for i, x in enumerate((0.0, 5.0, 1.0, 4.0)):
        spark.createDataFrame([(i, None, 7, [x, 0.0])], schema).withColumn("ts", F.timestamp_seconds(F.lit(i * 60))).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    raw = streams.file_stream(spark, f"{tmp_path}/in", schema, 1)  # a file a batch
    got = {r["query_id"]: (r["nearest"], r["dist"]) for r in streams.run_once(streams.nearest_before(raw, 2, L2), str(tmp_path)).collect()}
    assert got == {0: (None, None), 1: (0, 5.0), 2: (0, 1.0), 3: (1, 1.0)}


def test_a_key_is_seen_once(spark, tmp_path):
    schema = "query_id long, ts timestamp, user_id long, q_obj array<double>"
    rows = spark.range(5).select(F.col("id").alias("query_id"), F.timestamp_seconds(F.col("id") + 1_700_000_000).alias("ts"), F.lit(1).cast("long").alias("user_id"), F.array(F.lit(1.0)).alias("q_obj"))
    for _ in range(3):
        rows.write.mode("append").parquet(f"{tmp_path}/in")
    out = streams.run_once(streams.first_seen(streams.file_stream(spark, f"{tmp_path}/in", schema, 1), "query_id"), str(tmp_path))
    assert sorted(r["query_id"] for r in out.collect()) == list(range(5))
