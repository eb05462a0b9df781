"""Larger sets and odd rows: the findings of round 2."""

import pickle

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from metrictree import queries
from metrictree.functions import metrics, runs
from metrictree.functions.geometry import LevelGeometry
from metrictree.functions.metrics import EDIT, HAMMING_BITS, HAMMING_TEXT, JACCARD, JACCARD_RUNS, text_bits
from metrictree.operators import rings, scan, search, tree
from metrictree.operators.baselines import ClusterList
from metrictree.operators.objects import prepare
from metrictree.sources import fixtures


def test_hamming_join_keeps_repeated_rows(spark):
    """As SQL: a row that comes twice gives its pairs twice; equal ids never pair."""
    rng = np.random.default_rng(3)
    rows = [(i, int(x)) for i, x in enumerate(rng.integers(0, 1 << 12, 300))]
    rows += rows[:40] + [(7, rows[8][1])]
    got = sorted((r["query_id"], r["obj_id"], r["dist"]) for r in scan.hamming_join(spark.createDataFrame(rows, "obj_id long, obj long"), 3).collect())
    assert got == sorted((i, j, float((a ^ b).bit_count())) for i, a in rows for j, b in rows if i != j and (a ^ b).bit_count() <= 3)


def test_hamming_join_deals_a_row_ten_times_at_nine_bits(spark):
    plan = scan.hamming_join(spark.range(5).select(F.col("id").alias("obj_id"), F.col("id").alias("obj")), 9)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and plan.count("shiftrightunsigned") <= 10


def sql_rows(small, name):
    c = duckdb.connect()
    for t in ("orders", "customer", "nation", "embeddings", "documents", "lineitem"):
        c.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    return c.execute(entry.oracle_sql()[name]).df()


def same(got, want):
    text = lambda d: sorted(str(tuple(None if x != x else x for x in r)) for r in d[sorted(want.columns)].astype(object).itertuples(index=False))
    return sorted(got.columns) == sorted(want.columns) and text(got) == text(want)


@pytest.mark.parametrize("name", ["knn_bits48", "range_bits48", "range_bitstr48", "answers_anti", "answers_cube", "answers_except", "answers_full_outer", "answers_intersect", "answers_grouping_sets", "answers_members"])
def test_more_objects_than_a_tree_may_hold(spark, small, monkeypatch, name):
    monkeypatch.setattr(tree, "LOCAL_OBJECTS", 100)
    monkeypatch.setattr(queries, "_HELD", {})
    assert same(entry.queries()[name](spark, small).toPandas(), sql_rows(small, name))


def test_rings_with_small_shelves_and_a_second_radius_equal_a_scan(spark, small, monkeypatch):
    """Buckets over several shelves, shelves of several buckets, a radius from a sample; equal query ids are queries of their own in a range."""
    monkeypatch.setattr(rings, "SHELF", (40, 90))
    monkeypatch.setattr(rings, "SECOND_SAMPLE", 100)
    objs = tree._kept(prepare(fixtures.bits48(spark, small)))
    ix = rings.build_rings(objs, HAMMING_BITS, 20, seed=1)
    assert (rings._shelves(ix, 5)["parts"] > 1).any()
    q = fixtures.sampled_queries(objs, 6).withColumns({"r": F.lit(16.0), "k": F.lit(7)})
    key = lambda df: sorted(map(tuple, df.select("query_id", "obj_id", "dist").collect()))
    assert key(rings.rings_range(ix, q)) == key(scan.scan_range(objs, q, HAMMING_BITS))
    assert key(rings.rings_knn(ix, q)) == key(scan.scan_knn(objs, q, HAMMING_BITS))
    assert len(key(rings.rings_range(ix, q.unionByName(q)))) == 2 * len(key(rings.rings_range(ix, q)))
    plan = rings.rings_range(ix, q)._jdf.queryExecution().optimizedPlan().toString()
    assert "CoGroup" in plan  # distances are taken a shelf at a time, not a joined row at a time


def test_hamming_distances_of_two_letter_texts_by_bits():
    rng = np.random.default_rng(2)
    for letters, size in (("01", 48), ("ab", 64), ("x", 5)):
        texts = ["".join(rng.choice(list(letters), size)) for _ in range(50)]
        store = HAMMING_TEXT.pack(texts)
        bits = text_bits(HAMMING_TEXT, store)
        for q in (texts[3], texts[4][:-1] + "é", "z" * size):
            d = HAMMING_TEXT.many(HAMMING_TEXT.one(q), store, np.arange(50))
            for rows in (None, np.arange(0, 50, 3)):
                got, x = HAMMING_TEXT.found(HAMMING_TEXT.one(q), store, rows, 20.0, bits)
                want = np.flatnonzero(d <= 20) if rows is None else rows[d[rows] <= 20]
                assert got.tolist() == want.tolist() and x.tolist() == d[want].tolist()
    assert text_bits(HAMMING_TEXT, HAMMING_TEXT.pack(["01", "012"])) is None and text_bits(HAMMING_TEXT, HAMMING_TEXT.pack(["01", "23"])) is None


def test_classic_hst_distance_reads_the_vectors(spark, small):
    got = entry.queries()["classic_hst_distance"](spark, small)
    want = sql_rows(small, "classic_hst_distance")
    assert same(got.toPandas(), want)
    assert len(want) == queries.objects(spark, small, "vec2").count() and want["level"].nunique() > 1


def test_space_report_of_more_objects_than_a_tree_may_hold(spark, small, monkeypatch):
    want = entry.queries()["space_report"](spark, small).collect()
    monkeypatch.setattr(tree, "LOCAL_OBJECTS", 100)
    monkeypatch.setattr(queries, "_HELD", {})
    assert entry.queries()["space_report"](spark, small).collect() == want


def test_edit_distances_by_bits_equal_those_by_lines():
    rng = np.random.default_rng(4)
    for letters, most in (("abc", 9), ("abé😀", 40), ("ab", 70), ("abcdefghij", 64), ("ab", 31), ("ab", 33)):
        texts = ["".join(rng.choice(list(letters), rng.integers(0, most + 1))) for _ in range(300)] + ["", "a" * most]
        store = EDIT.pack(texts)
        for q in (texts[3], texts[-2], "zzzzz", texts[7] + "b" * 80):
            for rows in (np.arange(len(texts)), np.arange(0, len(texts), 3)):
                code = EDIT.one(q)
                want = metrics._edit_lines(code, store, rows)
                assert metrics._edit_bits(code, store, rows[store[1][rows] <= 64]).tolist() == want[store[1][rows] <= 64].tolist()
                assert EDIT.many(code, store, rows).tolist() == want.tolist()
                assert np.minimum(EDIT.within(code, store, rows, 3.0), 4).tolist() == np.minimum(want, 4).tolist()
    assert pickle.loads(pickle.dumps(store)).where(97).tolist() == store.where(97).tolist()


@pytest.mark.parametrize("name", ["cost_build", "cost_pages"])
def test_costs_of_more_objects_than_a_tree_may_hold(spark, small, monkeypatch, name):
    want = entry.queries()[name](spark, small).toPandas()
    monkeypatch.setattr(tree, "LOCAL_OBJECTS", 1_000)
    monkeypatch.setattr(queries, "_HELD", {})
    got = entry.queries()[name](spark, small).toPandas()
    assert queries._dealt(spark, small, "bits48")[1] > 1 and len(got) == len(want)
    if name == "cost_build":
        key = ["data", "method"]
        got, want = (t.set_index(key).sort_index() for t in (got, want))
        assert (got["n"] == want["n"]).all() and (got["n_dist"] > 0).all()
        assert got.loc[("bits48", "tree"), "bytes"] == want.loc[("bits48", "tree"), "bytes"]  # the same tree


def test_method_costs_of_more_objects_than_a_tree_may_hold(spark, small, monkeypatch):
    monkeypatch.setattr(tree, "LOCAL_OBJECTS", 1_000)
    monkeypatch.setattr(queries, "_HELD", {})
    monkeypatch.setattr(queries, "FAMILIES", {k: queries.FAMILIES[k] for k in ("pivot_tree", "cluster_list")})
    got = queries.method_costs(spark, small, "bits48").toPandas().set_index(["method", "kind"])["n_dist"]
    assert len(got) == 10 and (got > 0).all() and got["scan", "knn"] == 1500 and (got <= 1500 * 1.1).all()


def test_cluster_list_takes_the_same_members_as_a_stable_sort():
    rng = np.random.default_rng(5)
    values = rng.integers(0, 1 << 12, 500).tolist()
    left = np.arange(500)
    for c, _, rows, away in ClusterList(left, values, HAMMING_BITS, bucket=20).clusters:
        d = HAMMING_BITS.many(HAMMING_BITS.one(values[c]), HAMMING_BITS.pack(values), left)
        order = np.argsort(d, kind="stable")[:21]
        assert c == left[0] and rows.tolist() == left[order].tolist() and away.tolist() == d[order].tolist()
        left = np.delete(left, order)
    assert not len(left)


def test_range_join_two_tables_meets_only_words_with_a_common_rest(spark, small):
    got = entry.queries()["range_join_two_tables"](spark, small)
    assert same(got.toPandas(), sql_rows(small, "range_join_two_tables"))
    assert "CoGroup" not in got._jdf.queryExecution().optimizedPlan().toString()  # no word is sent to shelves of all others


def test_nearest_words_of_a_large_set_go_by_rings(spark, small, monkeypatch):
    monkeypatch.setattr(queries, "KNN_TREE", 100)
    monkeypatch.setattr(queries, "_HELD", {})
    got = entry.queries()["knn_words_de"](spark, small)
    assert same(got.toPandas(), sql_rows(small, "knn_words_de"))
    assert "CoGroup" in got._jdf.queryExecution().optimizedPlan().toString()


def test_a_range_without_rules_meets_every_object_at_once(spark, small, monkeypatch):
    """Answers and counters of the walk from node to node, which an unknown rule's name leaves as it was."""
    s = search.searcher(queries._index(spark, small, "words_es"))
    calls, q = [], EDIT.one("casa")
    monkeypatch.setattr(s, "far", lambda *a, far=s.far: calls.append(1) or far(*a))
    _, rows, dist, cost = s.range(q, 2.0, frozenset())
    assert len(calls) == 1
    intervals, rows2, dist2, cost2 = s.range(q, 2.0, frozenset({"no rule"}))
    assert not intervals and cost == cost2 and cost.n_dist == len(s.ids)
    assert dict(zip(rows.tolist(), dist.tolist(), strict=True)) == dict(zip(rows2.tolist(), dist2.tolist(), strict=True)) and len(rows)


def test_range_shingles_builds_no_tree_over_all_sets(spark, small, monkeypatch):
    """a tree compares all pairs of sets in one task. Several shelves, none of all objects."""
    def refused(*_, **__):
        raise AssertionError("a tree over all sets")

    monkeypatch.setattr(tree, "build_local", refused)
    monkeypatch.setattr(queries, "_HELD", {})
    monkeypatch.setattr(rings, "SHELF", (100, 1_000))
    assert same(entry.queries()["range_shingles"](spark, small).toPandas(), sql_rows(small, "range_shingles"))
    index = next(v for k, v in queries._HELD.items() if k[1] == "rings")
    assert len(rings._shelves(index, 2)) > 1 and rings._shelves(index, 2)["parts"].max() > 1


def test_range_shingles_of_odd_documents(spark, tmp_path):
    rng = np.random.default_rng(5)
    some = lambda n, of=3: " ".join(rng.choice(list("abcdefghij")[:of], n))
    texts = [None, "", "one two", "A,b;c!", "a b c a b", "b c a b c", "a b c a b c a", "\u212aelvin \u0130x y\u00e9z q", *(some(int(n)) for n in rng.integers(2, 40, 60)), *(some(300, 10) for _ in range(3))]
    rows = [(i * 50, t) for i, t in enumerate(texts)] + [(100 * i + 7, t) for i, t in enumerate(texts[3:12])] + [(-100, "a b c d"), (400, "a b d c e")]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    c = duckdb.connect()
    c.execute(f"create view documents as select * from '{tmp_path}/documents.parquet/*.parquet'")
    want = c.execute(entry.oracle_sql()["range_shingles"]).df()
    assert (want["dist"] > 0).sum() > 100 and same(entry.queries()["range_shingles"](spark, str(tmp_path)).toPandas(), want)


@pytest.mark.parametrize("words", [runs.WORDS, 2])
def test_packed_texts_have_the_distances_of_their_sets(monkeypatch, words):
    """With three numbers of words in one, and with pairs of words numbered first; words and pairs that a store doesn't know."""
    monkeypatch.setattr(runs, "WORDS", words)
    rng = np.random.default_rng(6)
    texts = ["", "a", "a b", "a b c", "a b c a b c", *(" ".join(rng.choice(list("abcdef"), int(n))) for n in rng.integers(3, 60, 40))]
    asked = [*texts, "x y z", "a b x b c d", "f e d c b a f e"]
    sets = lambda t: frozenset(" ".join(t.split()[i : i + 3]) for i in range(len(t.split()) - 2))
    store, plain = pickle.loads(pickle.dumps(JACCARD_RUNS.pack([runs.packed(t) for t in texts]))), [sets(t) for t in texts]
    rows = rng.permutation(len(texts))
    for t in asked:
        assert JACCARD_RUNS.many(JACCARD_RUNS.one(runs.packed(t)), store, rows).tolist() == JACCARD.many(sets(t), plain, rows).tolist()
    assert JACCARD_RUNS.between(runs.packed("a b c"), runs.packed("")) == 1.0
    assert [len(JACCARD_RUNS.pack(x)) for x in ([], [runs.packed("a b")])] == [0, 1]
    same_sets = {runs.same_set(t.split()) for t in ("a b c a b", "b c a b c", "a b c a b c a")}
    assert len(same_sets) == 1 and runs.same_set(["a", "b", "c"]) not in same_sets


def test_long_texts_are_routed_in_pieces(monkeypatch):
    monkeypatch.setattr(rings, "PIECE", 2)
    objs = [b"x" * n for n in (64, 64, 64, 640, 1, 1, 64)]
    pieces = rings._pieces(objs, JACCARD_RUNS)
    assert len(pieces) > 2 and [x for p in pieces for x in objs[p]] == objs
    assert rings._pieces(["a", "b"], EDIT) == [slice(0, 2)]


@pytest.mark.parametrize("most", [1_000_000, 150])
def test_a_routed_tree_meets_the_same_centers_as_a_local_one(spark, small, monkeypatch, most):
    """F8: members of a group meet its centers in order, many at once, and none twice; small groups are carved together."""
    monkeypatch.setattr(tree, "SMALL", 40)
    objs = tree._kept(prepare(fixtures.bits48(spark, small)))
    key = lambda ix: sorted(map(str, ix.objects.select("obj_id", "leaf_pos", "parent_cp", "start_lev", "dis2cp", "n_centers", "trace").collect()))
    assert key(tree.build_routed(objs, HAMMING_BITS, 50, seed=7, max_group=most, batch=60)) == key(tree.build_local(objs, HAMMING_BITS, seed=7))


def test_a_top_of_one_object_and_an_empty_set_are_routed(spark, small):
    objs = prepare(fixtures.bits48(spark, small)).limit(40)
    assert tree.space_report(tree.build_routed(objs, HAMMING_BITS, 1)).first()["objects"] == 40
    assert tree.build_routed(objs.limit(0), HAMMING_BITS, 5).objects.count() == 0


@pytest.mark.parametrize("annulus", [True, False])
def test_centers_met_in_blocks_are_those_met_one_by_one(monkeypatch, annulus):
    rng = np.random.default_rng(8)
    near = np.repeat(rng.integers(0, 1 << 48, 60), 25) ^ (np.int64(1) << rng.integers(0, 48, 1500))
    for values in (rng.integers(0, 1 << 48, 3000), rng.integers(0, 1 << 12, 1500), near):
        values, made = np.unique(values), []
        rng.shuffle(values)
        for block, tile in ((64, 128), (1, 1024)):
            monkeypatch.setattr(tree, "BLOCK", block)
            monkeypatch.setattr(tree, "TILE", tile)
            c = tree.Carver(HAMMING_BITS, HAMMING_BITS.pack(values), LevelGeometry(0.66, 40.0), annulus)
            c.open = []
            c.root(0, np.arange(1, len(values)))
            c.run()
            made.append((c.groups, c.start, sorted(c.captures), c.compared.tolist(), c.distances, c.leaf_order(0)))
        assert made[0] == made[1]


@pytest.mark.parametrize("metric, values", [(HAMMING_BITS, [0, 1, 3, 7, 15]), (HAMMING_TEXT, ["0000", "0001", "0011", "0111", "1111"])])
def test_counted_bits_are_compared_with_a_radius_as_bytes(metric, values):
    """answers for whole, broken, negative and infinite radii; the counts are never made doubles to be compared."""
    seen = []

    class Seen(np.ndarray):
        def __array_ufunc__(self, ufunc, method, *inputs, **kwargs):
            seen.extend(np.asarray(x).dtype for x in inputs if ufunc is np.less_equal)
            plain = lambda x: np.asarray(x) if isinstance(x, Seen) else x
            out = getattr(ufunc, method)(*map(plain, inputs), **kwargs)
            return out.view(Seen) if isinstance(out, np.ndarray) else out

    store = metric.pack(values)
    bits = text_bits(metric, store)
    bits = bits and (bits[0].view(Seen), *bits[1:])
    for r, n in ((0.0, 1), (1.9, 2), (2.0, 3), (300.0, 5), (np.inf, 5), (-0.5, 0), (float("nan"), 0)):
        del seen[:]
        rows, d = metric.found(metric.one(values[0]), store if bits else store.view(Seen), None, r, bits)
        assert rows.tolist() == list(range(n)) and d.tolist() == list(range(n))
        assert not r >= 0 or seen == [np.dtype(np.uint8)] * 2
