import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from metrictree.functions import measures
from metrictree.functions.geometry import LEAF, LevelGeometry
from metrictree.functions.metrics import ABS_DIFF, ANGULAR, EDIT, HAMMING_BITS, HAMMING_TEXT, JACCARD, L1, L2, LINF, Lp, metric, register_metric
from metrictree.operators import baselines, learned, lipschitz, rings, scan, search, tree
from metrictree.operators.objects import expand_members, prepare
from metrictree.sources import fixtures


def key(df):
    return sorted((r["query_id"], r["obj_id"], round(r["dist"], 6)) for r in df.select("query_id", "obj_id", "dist").collect())


@pytest.fixture(scope="module")
def words(spark, small):
    objs = tree._kept(prepare(fixtures.words(spark, small, "fr")))
    return objs, tree.build_local(objs, EDIT, seed=3), fixtures.sampled_queries(objs, 4).cache()


@pytest.fixture(scope="module")
def points(spark, small):
    objs = tree._kept(prepare(fixtures.vectors(spark, small, 4)))
    return objs, tree.build_local(objs, L2, seed=3), fixtures.sampled_queries(objs, 4).cache()


VALUES = {
    L1: [[1.0, 2.0], [0.5, -1.0]], L2: [[1.0, 2.0], [0.5, -1.0]], LINF: [[1.0, 2.0], [0.5, -1.0]], Lp(3): [[1.0, 2.0], [0.5, -1.0]], ANGULAR: [[1.0, 2.0], [0.5, -1.0]],
    EDIT: ["kitten", "sitting"], HAMMING_BITS: [12345, 998], HAMMING_TEXT: ["10110", "11100"], ABS_DIFF: [1.5, -2.0], JACCARD: [["a", "b"], ["b", "c"]],
}


@pytest.mark.parametrize("m", VALUES, ids=lambda m: m.name)
def test_kernel_and_column_agree(spark, m):
    a, b = VALUES[m]
    row = spark.createDataFrame([(a, b)], f"a {m.sql_type}, b {m.sql_type}").select(m.expr(F.col("a"), F.col("b")).alias("d")).first()
    assert abs(row["d"] - m.between(a, b)) < 1e-9 and m.between(a, a) == pytest.approx(0, abs=1e-6)
    assert metric(m.name).name == m.name


def test_edit_distances():
    rng = random.Random(1)
    xs = ["".join(rng.choice("abc") for _ in range(rng.randint(0, 9))) for _ in range(40)] + ["é", "日本語"]

    def slow(a, b):
        row = list(range(len(b) + 1))
        for i, c in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, e in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (c != e))
        return row[-1]

    store = EDIT.pack(xs)
    for q in xs:
        assert EDIT.many(EDIT.one(q), store, np.arange(len(xs))).tolist() == [slow(q, x) for x in xs]


def test_worked_example(spark):
    """Distances, weights, and the answers of the six sequences."""
    objs = prepare(fixtures.dna6(spark))
    d = {(r["a"], r["b"]): r["d"] for r in objs.select(F.col("obj_id").alias("a"), "obj").crossJoin(objs.select(F.col("obj_id").alias("b"), F.col("obj").alias("o2"))).select("a", "b", EDIT.expr(F.col("obj"), F.col("o2")).alias("d")).collect()}
    assert [d[0, i] for i in range(6)] == [0, 5, 1, 3, 2, 3] and [d[3, i] for i in range(6)] == [3, 4, 2, 0, 2, 3]
    g = LevelGeometry(0.97, 5.0)
    assert [round(float(g.w(i)), 2) for i in (1, 2, 3, 4)] == [7.76, 3.88, 1.94, 0.97]
    assert g.level_of(np.array([5.0, 3.0, 2.0, 1.0])).tolist() == [1, 2, 2, 3]
    # v0 is made the first center; the others follow by id
    forced = objs.withColumn("prio", F.col("obj_id"))
    index = tree.build_local(forced, EDIT, beta=0.97)
    assert index.nodes().count() == 9
    root = index.centers.where("cp_id = 0").first()
    assert root["levs"] == [1, 2, 3, LEAF] and root["rs"] == [6, 5, 2, 1]
    assert index.objects.where("obj_id = 1").first()["leaf_pos"] == 5
    q = spark.createDataFrame([(0, fixtures.DNA[0], 1.0, 2)], "query_id long, q_obj string, r double, k int")
    assert key(search.range_search(index, q)) == [(0, 0, 0.0), (0, 2, 1.0)]
    assert key(search.knn_search(index, q)) == [(0, 0, 0.0), (0, 2, 1.0)]


def test_invariants(points):
    objs, index, _ = points
    s = search.searcher(index)
    n = len(s.ids)
    assert sorted(r["leaf_pos"] for r in index.objects.select("leaf_pos").collect()) == list(range(n))
    assert n <= index.nodes().count() <= 2 * n - 1
    for c in range(n):
        d = measures.np.asarray(s.metric.many(measures._stored(s, c), s.store, np.arange(n)))
        for i, (lev, r) in enumerate(zip(s.levs[c], s.rs[c], strict=True)):
            assert (d[c:r] <= s._radius(c, i) + 1e-12).all()
            if lev < LEAF:
                inside = s.rs[c][i + 1]
                assert (d[inside:r] > s.geometry.w(lev + 1)).all()
                kids = s.children.get((c, lev), (np.zeros(0, int),))[0]
                assert list(kids) == sorted(kids) and (len(kids) or (c, lev) in s.records)
    saving = tree.space_report(index).first()["saving"]
    assert 0.36 <= saving <= 0.5


def test_routed_and_annulus_give_the_same_tree(words):
    objs, index, _ = words
    a = index.objects.select("obj_id", "leaf_pos", "parent_cp", "start_lev", "dis2cp")
    for size in (1, 37, 400):
        b = tree.build_routed(objs.repartition(3), EDIT, size, seed=3).objects.select(*a.columns)
        assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0
    b = tree.build_routed(objs, EDIT, 20, seed=3, max_group=100, batch=30).objects.select(*a.columns)
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0
    b = tree.build_local(objs, EDIT, seed=3, annulus=False).objects.select(*a.columns)
    assert a.exceptAll(b).count() == 0


@pytest.mark.parametrize("rules", [search.ALL, search.MTREE, *[frozenset({r}) for r in sorted(search.ALL)], frozenset()], ids=lambda r: "+".join(sorted(r)) or "none")
def test_every_rule_keeps_the_answers(words, rules):
    objs, index, q = words
    for r in (0.0, 2.0, 6.0):
        asked = q.withColumn("r", F.lit(r))
        assert key(search.range_search(index, asked, rules)) == key(scan.scan_range(objs, asked, EDIT))
    asked = q.withColumn("k", F.lit(12))
    assert key(search.knn_search(index, asked, rules)) == key(scan.scan_knn(objs, asked, EDIT))


def test_sizes_of_answers(points):
    objs, index, q = points
    n = objs.count()
    for k in (1, n, n + 1):
        asked = q.withColumn("k", F.lit(k))
        assert key(search.knn_search(index, asked)) == key(scan.scan_knn(objs, asked, L2))
    assert search.range_search(index, q.withColumn("r", F.lit(1e6))).count() == 4 * n
    assert search.range_search(index, q.limit(0).withColumn("r", F.lit(1.0))).count() == 0


@pytest.mark.parametrize("options", [{"page": 16}, {"flat": 8}], ids=["page", "flat"])
def test_whole_groups(points, options):
    objs, _, q = points
    index = tree.build_local(objs, L2, seed=3, **options)
    r, k = q.withColumn("r", F.lit(0.2)), q.withColumn("k", F.lit(9))
    assert key(search.range_search(index, r)) == key(scan.scan_range(objs, r, L2))
    assert key(search.knn_search(index, k)) == key(scan.scan_knn(objs, k, L2))


def test_equal_distances_compare_everything(spark):
    objs = prepare(spark.createDataFrame([(i, chr(97 + i) * 4) for i in range(20)], "id long, obj string"))
    index = tree.build_local(objs, HAMMING_TEXT, beta=0.6, annulus=False)
    assert measures.trace_stats(index.objects).first()["total"] >= 20 * 19 // 2


def test_rings_and_pivots(points, words):
    for (objs, _, q), m, r in ((points, L2, 0.2), (words, EDIT, 3.0)):
        asked, near = q.withColumn("r", F.lit(r)), q.withColumn("k", F.lit(7))
        ring, table = rings.build_rings(objs, m, 60, seed=3), lipschitz.PivotTable(objs, m, 4)
        want, first = key(scan.scan_range(objs, asked, m)), key(scan.scan_knn(objs, near, m))
        assert key(rings.rings_range(ring, asked)) == want and key(table.range(asked)) == want
        assert key(rings.rings_knn(ring, near)) == first and key(table.knn(near)) == first


@pytest.mark.parametrize("name", baselines.FAMILIES)
def test_families(points, name):
    objs, _, q = points
    family = baselines.Family(objs, L2, name)
    r, k = q.withColumn("r", F.lit(0.2)), q.withColumn("k", F.lit(9))
    assert key(family.range(r)) == key(scan.scan_range(objs, r, L2))
    assert key(family.knn(k)) == key(scan.scan_knn(objs, k, L2))


@pytest.mark.parametrize("kind", ["gbt", "nearest"])
def test_learned_radius_is_safe_and_exact(points, kind):
    objs, index, q = points
    model = learned.fit_position_model(index, 5, kind)
    asked = learned.initial_radius(index, model, q.withColumn("k", F.lit(8)))
    true = {r["query_id"]: r["d"] for r in scan.scan_knn(objs, q.withColumn("k", F.lit(8)), L2).groupBy("query_id").agg(F.max("dist").alias("d")).collect()}
    assert all(r["r0"] >= true[r["query_id"]] for r in asked.collect())
    assert key(search.knn_search(index, asked, starts="r0")) == key(scan.scan_knn(objs, q.withColumn("k", F.lit(8)), L2))


def test_any_leaf_gives_a_safe_radius(points):
    _, index, _ = points
    s = search.searcher(index)
    q = measures._stored(s, 7) + 0.01
    d = np.sort(s.metric.many(q, s.store, np.arange(len(s.ids))))
    for row in range(0, len(s.ids), 7):
        for k in (1, 5, 50):
            c, i = s.climb(row, k)
            assert float(s.metric.many(q, s.store, np.array([c]))[0]) + s._radius(c, i) >= d[k - 1] - 1e-12


def test_members_nulls_and_single_objects(spark):
    rows = [(1, 5.0), (2, 5.0), (3, None), (None, 7.0), (4, 6.0)]
    objs = prepare(spark.createDataFrame(rows, "id long, obj double"))
    assert sorted((r["obj_id"], r["members"]) for r in objs.collect()) == [(1, [1, 2]), (4, [4])]
    q = spark.createDataFrame([(9, 5.2, 0.5)], "query_id long, q_obj double, r double")
    index = tree.build_local(objs, ABS_DIFF)
    got = expand_members(search.range_search(index, q), objs)
    assert sorted(r["obj_id"] for r in got.collect()) == [1, 2]
    one = tree.build_local(objs.where("obj_id = 4"), ABS_DIFF)
    assert search.range_search(one, q.withColumn("r", F.lit(1.0))).count() == 1


def test_saved_index_answers_alike(spark, points, tmp_path):
    _, index, q = points
    index.save(str(tmp_path))
    asked = q.withColumn("r", F.lit(0.2))
    assert key(search.range_search(tree.load_index(spark, str(tmp_path)), asked)) == key(search.range_search(index, asked))


def test_costs_fall_below_the_scan(words):
    objs, index, q = words
    n = objs.count()
    for r in (1.0, 20.0):  # small, and so large that whole balls are accepted
        assert search.costs(search.range_raw(index, q.withColumn("r", F.lit(r)))).agg(F.max("n_dist")).first()[0] < n


def test_user_metric(spark):
    m = register_metric("gap_test", lambda a, b: abs(a - b), "double")
    objs = prepare(spark.createDataFrame([(i, float(i * i % 97)) for i in range(50)], "id long, obj double"))
    q = spark.createDataFrame([(1, 30.0, 9.0)], "query_id long, q_obj double, r double")
    assert key(search.range_search(tree.build_local(objs, m), q)) == key(scan.scan_range(objs, q, ABS_DIFF))


def test_page_cache():
    assert measures.page_counts([0, 1, 16, 0, 32, 16], 16, 2) == 4


def counted(index):
    """A searcher whose kernel counts what it evaluates."""
    import copy
    import dataclasses

    seen = [0]
    s = copy.copy(search.searcher(index))
    many = s.metric.many

    def counting(q, store, rows):
        seen[0] += len(rows)
        return many(q, store, rows)

    s.metric = dataclasses.replace(s.metric, many=counting)
    return s, seen


ABLATIONS = [search.ALL, search.MTREE, frozenset(), *(search.ALL - {x} for x in ("R4", "R7", "R8", "DT"))]


@pytest.mark.parametrize("kind", ["words", "points"])
def test_every_evaluated_distance_is_counted(request, kind):
    objs, index, _ = request.getfixturevalue(kind)
    s, seen = counted(index)
    stored = [r["obj"] for r in objs.orderBy("prio").limit(12).collect()]
    every = np.arange(len(s.ids))
    spent = {}
    for rules in ABLATIONS:
        for obj in stored:
            q = s.metric.one(obj)
            d = search.searcher(index).metric.many(q, s.store, every)
            r = float(np.quantile(d, 0.05))
            seen[0] = 0
            intervals, single, _, cost = s.range(q, r, rules)
            assert cost.n_dist == seen[0]
            found = sorted([*(x for lo, hi in intervals for x in range(lo, hi)), *single.tolist()])
            assert found == np.flatnonzero(d <= r).tolist()
            spent[rules] = spent.get(rules, 0) + cost.n_dist
            seen[0] = 0
            rows, dist, cost = s.knn(q, 7, rules)
            assert cost.n_dist == seen[0] and np.allclose(dist, np.sort(d)[:7])
    print({"all" if x == search.ALL else "without " + "+".join(sorted(search.ALL - x)): n for x, n in spent.items()})
    assert all(spent[search.ALL] <= 1.02 * spent[x] for x in ABLATIONS)  # a rule also changes which siblings are seen first


def test_distortion_of_small_nodes(points):
    _, index, _ = points
    s = search.searcher(index)
    assert s.distortion
    rng = random.Random(3)
    for (c, lev), worst in rng.sample(sorted(s.distortion.items()), 40):
        hi = s.rs[c][s.levs[c].index(lev)]
        ratios = []
        for x in range(c, hi):
            level = measures.common_levels(s, x)
            for y in range(x + 1, hi):
                ratios.append(s.geometry.tree_distance(int(level[y]), s.height) / np.linalg.norm(s.store[x] - s.store[y]))
        assert worst == pytest.approx(max(ratios))


@pytest.mark.parametrize("m", VALUES, ids=lambda m: m.name)
def test_pairs_agree_with_one_against_many(m):
    store = m.pack([*VALUES[m], VALUES[m][0]])
    a, b = np.array([0, 1, 2, 0]), np.array([1, 2, 0, 0])
    want = [m.between(([*VALUES[m], VALUES[m][0]])[i], ([*VALUES[m], VALUES[m][0]])[j]) for i, j in zip(a, b)]
    assert np.allclose(m.pairs(store, a, b), want, atol=1e-6)


def test_queries_without_an_answer(spark, points, words):
    _, index, _ = points
    rows = [(1, None, 1.0, 3), (2, [1.0], 1.0, 3), (3, [float("nan")] * 4, 1.0, 3), (4, [0.0] * 4, None, None), (5, [0.0] * 4, -1.0, 0), (6, [0.0] * 4, 9.0, 2), (6, [0.0] * 4, 9.0, 2)]
    q = spark.createDataFrame(rows, "query_id long, q_obj array<double>, r double, k int").withColumn("obj_id", F.lit("x"))
    assert {r["query_id"] for r in search.range_search(index, q).collect()} == {6} and search.knn_search(index, q).count() == 4
    long = spark.createDataFrame([(1, "x" * 20_000, 30.0, 1), (2, None, 1.0, 1), (3, "", 1.0, 1)], "query_id long, q_obj string, r double, k int")
    found = search.knn_search(words[1], long).collect()
    assert {r["query_id"] for r in found} == {1, 3} and search.range_search(words[1], long.where("query_id <> 3")).count() == 0


def test_top_routes_and_descends_like_single_objects():
    rng = np.random.default_rng(5)
    every = rng.random((3000, 2)) * 100
    import pandas as pd

    from metrictree.functions.geometry import LevelGeometry

    sample = pd.DataFrame({"obj_id": np.arange(800), "obj": every[:800].tolist()})
    top = rings._carved(sample, L2, LevelGeometry(0.7, float(np.linalg.norm(every - every[0], axis=1).max())))
    cp, lvl, away = rings._route(top, every.tolist())
    alone = [rings._route(top, [x]) for x in every[::50].tolist()]
    assert [(int(a[0][0]), int(a[1][0])) for a in alone] == list(zip(cp[::50].tolist(), lvl[::50].tolist(), strict=True))
    visited = 0
    for q, r in zip(every[1000:1040], np.tile([0.0, 2.0, 9.0, 300.0], 10), strict=True):
        seen, shut = rings._descend(top, q, r + 1e-9)
        visited += len(seen) if r < 5 else 0
        d = np.linalg.norm(every - q, axis=1)
        for x in np.flatnonzero(d <= r).tolist():  # every answer lies in a bucket that is open
            c, level = (x, 0) if x < 800 else (int(cp[x]), int(lvl[x]))
            assert c in seen and level not in shut.get(c, []) and abs(seen[c] - (0.0 if x < 800 else away[x])) <= r + 1e-9
    assert visited < 0.4 * 20 * 800


def test_rings_of_nothing_and_null_queries(spark):
    asked = spark.createDataFrame([(1, "ab", 1.0, 2), (2, None, 1.0, 2)], "query_id long, q_obj string, r double, k int")
    for rows, want in (([], []), ([(1, "ab"), (2, "abc"), (3, "zzzz"), (4, None)], [(1, 1), (1, 2)])):
        ring = rings.build_rings(prepare(spark.createDataFrame(rows, "id long, obj string")), EDIT, 2)
        for answers in (rings.rings_range(ring, asked), rings.rings_knn(ring, asked)):
            assert sorted((r["query_id"], r["obj_id"]) for r in answers.collect()) == want
