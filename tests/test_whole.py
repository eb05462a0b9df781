"""Joins and measures of all rows against brute force."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from metrictree import queries
from metrictree.functions.geometry import LevelGeometry
from metrictree.functions.measures import classic_hst
from metrictree.functions.metrics import L2
from metrictree.operators import blocks, frontier, lipschitz, scan

FIXTURE = "/root/testdata/sf0.001"


def rows(df):
    return sorted((r["query_id"], r["obj_id"], r["dist"]) for r in df.collect())


@pytest.mark.parametrize("r", [0, 1, 4, 9, 13])
def test_hamming_join_is_exact(spark, r):
    rng = np.random.default_rng(r)
    base = rng.integers(0, 1 << 48, 40)
    x = [int(b) ^ sum(1 << int(i) for i in rng.choice(48, rng.integers(0, 12), replace=False)) for b in base for _ in range(6)] + [int(base[0])] * 2
    got = {(a, b, d) for a, b, d in rows(scan.hamming_join(spark.createDataFrame(list(enumerate(x)), "obj_id long, obj long"), r))}
    assert got == {(i, j, float((a ^ b).bit_count())) for i, a in enumerate(x) for j, b in enumerate(x) if i != j and (a ^ b).bit_count() <= r}


def test_measures_take_all_objects(spark):
    ask = lambda name: queries.QUERIES[name](spark, FIXTURE)
    objs = queries.objects(spark, FIXTURE, "vec2")
    n = objs.count()
    hst = lambda df: sorted(map(tuple, df.select("obj_id", "level", "center").collect()))
    assert hst(ask("classic_hst_centers")) == hst(classic_hst(objs, L2, LevelGeometry(0.75, 1.0), 5))
    pairs = lipschitz.pair_table(objs, lipschitz.pivot_coords(objs, lipschitz.random_pivots(objs, 3), L2).select("obj_id", "coords"), L2)
    assert tuple(ask("contraction_check").first()) == (n * (n - 1) // 2, 0)
    assert ask("embedding_distortion").first()[0] == pytest.approx(lipschitz.distortion(pairs).first()[0], abs=1e-3)
    want = {(r["obj_id"], r["set"]): r["coord"] for r in lipschitz.lipschitz_coords(objs, lipschitz.log_squared_sets(objs), L2).collect()}
    got = {(r["obj_id"], r["set"]): r["coord"] for r in ask("lipschitz_sets").collect()}
    assert len({i for i, _ in got}) == n and got == pytest.approx(want)
    stretch, known = ask("expected_distortion").toPandas(), frontier.expected_distortion(objs, L2)
    assert np.allclose(stretch.sort_values("tree")[["mean_stretch", "max_stretch", "bound"]], known[["mean_stretch", "max_stretch", "bound"]]) and stretch["dominates"].all()


def test_block_measures_of_nothing_and_of_one(spark):
    for n in (0, 1):
        objs = queries.objects(spark, FIXTURE, "vec2").limit(n)
        coords = objs.select("obj_id", F.array(F.lit(0.0)).alias("coords"))
        assert blocks.pair_report(objs, coords, L2).first()["pairs"] == 0
        assert blocks.classic_hst(objs, L2, LevelGeometry(0.75, 1.0), 5).count() == 5 * n
