"""Registered queries of the engine, and DuckDB SQL that gives the same rows by brute force."""

from __future__ import annotations


import random
import time
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import measures
from .functions.geometry import LevelGeometry
from .functions.metrics import ABS_DIFF, ANGULAR, EDIT, HAMMING_BITS, HAMMING_TEXT, JACCARD_RUNS, L1, L2, LINF, Lp, register_metric
from .operators import blocks, contractive, frontier, learned, lipschitz, rings, scan, search, tree
from .operators.baselines import FAMILIES, Family, built_by_parts
from .operators.objects import expand_members, prepare
from .plans.planner import choose
from .sources import fixtures, sql_surface
from .streaming import streams

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
_HELD: dict = {}

#: name: (objects, metric, SQL of (id, obj), SQL distance of a and b, SQL type of obj)
_WORDS = "SELECT DISTINCT ('0x' || substr(md5(obj), 1, 15))::BIGINT AS id, obj FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS obj FROM documents WHERE lang = '{}')"
_VEC = "SELECT vec_id AS id, embedding::DOUBLE[] AS obj FROM embeddings"
_VEC4 = "SELECT vec_id AS id, list_slice(embedding::DOUBLE[], 1, {}) AS obj FROM embeddings"
_BITS = "SELECT o_orderkey AS id, ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 12))::BIGINT AS obj FROM orders"
_NUM2 = "SELECT (x * 1000 + y)::BIGINT AS id, [x, y] AS obj FROM (SELECT DISTINCT l_quantity::DOUBLE AS x, round(100 * l_discount)::DOUBLE AS y FROM lineitem)"
_BAL = "SELECT c_custkey AS id, c_acctbal::DOUBLE AS obj FROM customer"
_SHINGLE = """SELECT doc_id AS id, list_sort(list_distinct([w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] for i in range(1, len(w) - 1)])) AS obj
  FROM (SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+') AS w FROM documents) WHERE len(w) >= 3"""
_L1 = "list_sum(list_transform(list_zip({a}, {b}), lambda x: abs(x[1] - x[2])))"
_LINF = "list_max(list_transform(list_zip({a}, {b}), lambda x: abs(x[1] - x[2])))"
_L2 = "list_distance({a}, {b})"
_L3 = "pow(list_sum(list_transform(list_zip({a}, {b}), lambda x: abs(x[1] - x[2]) ** 3)), 1 / 3.0::DOUBLE)"
_ANGULAR = "2 * asin(least(1.0::DOUBLE, sqrt(greatest(0.0::DOUBLE, 2 - 2 * list_cosine_similarity({a}, {b}))) / 2))"
_EDIT = "levenshtein({a}, {b})::DOUBLE"
_JACCARD = "1 - len(list_intersect({a}, {b})) / len(list_distinct(list_concat({a}, {b})))::DOUBLE"

SETS: dict[str, tuple] = {
    "vec64": (lambda s, d: fixtures.vectors(s, d), L2, _VEC, _L2),
    "vec4": (lambda s, d: fixtures.vectors(s, d, 4), L2, _VEC4.format(4), _L2),
    "vec2": (lambda s, d: fixtures.vectors(s, d, 2), L2, _VEC4.format(2), _L2),
    "vec4_l1": (lambda s, d: fixtures.vectors(s, d, 4), L1, _VEC4.format(4), _L1),
    "vec4_linf": (lambda s, d: fixtures.vectors(s, d, 4), LINF, _VEC4.format(4), _LINF),
    "vec4_l3": (lambda s, d: fixtures.vectors(s, d, 4), Lp(3), _VEC4.format(4), _L3),
    "vec4_angular": (lambda s, d: fixtures.vectors(s, d, 4), ANGULAR, _VEC4.format(4), _ANGULAR),
    **{f"words_{x}": (partial(fixtures.words, lang=x), EDIT, _WORDS.format(x), _EDIT) for x in ("en", "de", "es", "fr")},
    "bits48": (fixtures.bits48, HAMMING_BITS, _BITS, "bit_count(xor({a}, {b}))::DOUBLE"),
    "bitstr48": (fixtures.bitstr48, HAMMING_TEXT, f"SELECT id, lpad(bin(obj), 48, '0') AS obj FROM ({_BITS})", "hamming({a}, {b})::DOUBLE"),
    "num2": (fixtures.num2, L2, _NUM2, _L2),
    "acctbal": (fixtures.bal1, ABS_DIFF, _BAL, "abs({a} - {b})"),
    "shingles": (fixtures.shingle_texts, JACCARD_RUNS, _SHINGLE, _JACCARD),
}


def _held(spark: SparkSession, key: tuple, make):
    """Indexes and object sets serve several queries of a session."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _HELD:
        _HELD[key] = make()
    return _HELD[key]


def objects(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return _held(spark, ("objs", sf_dir, name), lambda: tree._kept(prepare(SETS[name][0](spark, sf_dir))))


def _index(spark: SparkSession, sf_dir: str, name: str, **options) -> tree.TreeIndex:
    return _held(spark, ("index", sf_dir, name, *sorted(options.items())), lambda: tree.build_local(objects(spark, sf_dir, name), SETS[name][1], seed=7, **options))


def _rounded(answers: DataFrame) -> DataFrame:
    return answers.withColumn("dist", F.round("dist", 6))


def _every(spark, sf_dir, name, step=100, rows=True, **values) -> DataFrame:
    """Every row whose id is divisible by step, asked for its object; without rows, the distinct objects that have such a row."""
    divisible = lambda i: i % step == 0
    o = objects(spark, sf_dir, name)
    q = o.select(F.explode("members").alias("query_id"), F.col("obj").alias("q_obj")).where(divisible(F.col("query_id"))) if rows else o.where(F.exists("members", divisible)).select(F.col("obj_id").alias("query_id"), F.col("obj").alias("q_obj"))
    return q.withColumns({k: F.lit(v) for k, v in values.items()})


def _ctes(name: str, step: int = 100) -> str:
    """Distinct objects, the queries (every row whose id is divisible by step), and all distances between them."""
    _, _, rows, dist = SETS[name]
    return f"""objs AS (SELECT min(id) AS obj_id, obj FROM ({rows}) WHERE obj IS NOT NULL GROUP BY obj),
q AS (SELECT id AS query_id, obj AS q_obj FROM ({rows}) WHERE obj IS NOT NULL AND id % {step} = 0),
d AS (SELECT query_id, obj_id, {dist.format(a="objs.obj", b="q_obj")} AS dist FROM objs, q)"""


def range_sql(name: str, r: float, step: int = 100) -> str:
    return f"WITH {_ctes(name, step)} SELECT query_id, obj_id, round(dist, 6) AS dist FROM d WHERE dist <= {r}::DOUBLE"


def knn_sql(name: str, k: int, step: int = 100) -> str:
    return f"""WITH {_ctes(name, step)}
SELECT query_id, obj_id, round(dist, 6) AS dist, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, obj_id) AS rank FROM d) WHERE rank <= {k}"""


def _add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        ORACLE[name] = sql


#: A radius of each set's range queries.
RADIUS = {"vec64": 1.25, "vec4": 0.16, "vec2": 0.05, "vec4_l1": 0.25, "vec4_linf": 0.12, "vec4_l3": 0.14, "vec4_angular": 0.3, "words_en": 2.0, "words_de": 2.0, "words_es": 2.0, "words_fr": 2.0, "bits48": 14.0, "bitstr48": 14.0, "num2": 4.0, "acctbal": 150.0, "shingles": 0.6}


def _rings(s, d, name) -> rings.RingIndex:
    return _held(s, ("rings", d, name), lambda: rings.build_rings(objects(s, d, name), SETS[name][1], 256, seed=7))


#: Above so many objects nearest neighbours go by rings: a query meets most of a tree one node at a time, and shelves in one go.
KNN_TREE = 200_000
#: Sets that go by rings at every size: nearly all sets of shingles lie at 1, so a tree over them compares all pairs, in one task.
BY_RINGS = {"shingles"}


def _beyond(s, d, name, most: int | None = None) -> bool:
    """More objects than a broadcast tree may hold."""
    return _held(s, ("count", d, name), lambda: objects(s, d, name).count()) > min(tree.LOCAL_OBJECTS, most or tree.LOCAL_OBJECTS)


def _range(s, d, name, r) -> DataFrame:
    """By the tree, or by rings around its top where it would hold too many objects."""
    q = _every(s, d, name, r=r)
    return rings.rings_range(_rings(s, d, name), q) if name in BY_RINGS or _beyond(s, d, name) else search.range_search(_index(s, d, name), q)


def _knn(s, d, name, k) -> DataFrame:
    q = _every(s, d, name, k=k)
    return rings.rings_knn(_rings(s, d, name), q) if _beyond(s, d, name, KNN_TREE) else search.knn_search(_index(s, d, name), q)


for _name in SETS:
    _add(f"range_{_name}", lambda s, d, x=_name: _rounded(_range(s, d, x, RADIUS[x])), range_sql(_name, RADIUS[_name]))
for _name in ("vec64", "vec4", "words_en", "words_de", "bits48", "num2"):
    _add(f"knn_{_name}", lambda s, d, x=_name: _rounded(_knn(s, d, x, 20)), knn_sql(_name, 20))
for _label, _rules in (("all", search.ALL), ("mtree", search.MTREE), ("r1_to_r6", frozenset({"R1", "R2", "R3", "R4", "R5", "R6"})), ("none", frozenset())):
    _add(f"range_rules_{_label}", lambda s, d, x=_rules: _rounded(search.range_search(_index(s, d, "words_es"), _every(s, d, "words_es", r=3.0), x)), range_sql("words_es", 3.0))
for _label in ("R4", "R7", "R8", "DT"):
    _add(f"range_rules_without_{_label.lower()}", lambda s, d, x=search.ALL - {_label}: _rounded(search.range_search(_index(s, d, "words_es"), _every(s, d, "words_es", r=3.0), x)), range_sql("words_es", 3.0))
    _add(f"knn_rules_without_{_label.lower()}", lambda s, d, x=search.ALL - {_label}: _rounded(search.knn_search(_index(s, d, "vec4"), _every(s, d, "vec4", k=10), x)), knn_sql("vec4", 10))
_add("knn_rules_mtree", lambda s, d: _rounded(search.knn_search(_index(s, d, "vec4"), _every(s, d, "vec4", k=10), search.MTREE)), knn_sql("vec4", 10))
_add("range_paged", lambda s, d: _rounded(search.range_search(_index(s, d, "vec4", page=16), _every(s, d, "vec4", r=0.16))), range_sql("vec4", 0.16))
_add("knn_paged", lambda s, d: _rounded(search.knn_search(_index(s, d, "num2", page=16), _every(s, d, "num2", k=20))), knn_sql("num2", 20))
_add("range_flat_leaf_vec64", lambda s, d: _rounded(search.range_search(_index(s, d, "vec64", flat=16), _every(s, d, "vec64", r=1.25))), range_sql("vec64", 1.25))
_add("scan_range", lambda s, d: _rounded(scan.scan_range(objects(s, d, "words_fr"), _every(s, d, "words_fr", r=3.0), EDIT)), range_sql("words_fr", 3.0))
_add("scan_knn", lambda s, d: _rounded(scan.scan_knn(objects(s, d, "vec4"), _every(s, d, "vec4", k=20), L2)), knn_sql("vec4", 20))
_add("range_bucketed", lambda s, d: _rounded(rings.rings_range(_rings(s, d, "words_es"), _every(s, d, "words_es", r=2.0))), range_sql("words_es", 2.0))
_add("knn_bucketed", lambda s, d: _rounded(rings.rings_knn(_rings(s, d, "bits48"), _every(s, d, "bits48", k=10))), knn_sql("bits48", 10))
for _family in FAMILIES:
    _fam = lambda s, d, x: _held(s, ("family", d, "num2", x), lambda: Family(objects(s, d, "num2"), L2, x))
    _add(f"range_{_family}", lambda s, d, x=_family, f=_fam: _rounded(f(s, d, x).range(_every(s, d, "num2", r=4.0))), range_sql("num2", 4.0))
    _add(f"knn_{_family}", lambda s, d, x=_family, f=_fam: _rounded(f(s, d, x).knn(_every(s, d, "num2", k=15))), knn_sql("num2", 15))
_table = lambda s, d: _held(s, ("pivots", d), lambda: lipschitz.PivotTable(objects(s, d, "vec4"), L2))
_add("range_pivot_table", lambda s, d: _rounded(_table(s, d).range(_every(s, d, "vec4", r=0.16))), range_sql("vec4", 0.16))
_add("knn_pivot_table", lambda s, d: _rounded(_table(s, d).knn(_every(s, d, "vec4", k=20))), knn_sql("vec4", 20))
_add("candidate_counts", lambda s, d: _table(s, d).candidates(_every(s, d, "vec4", r=0.16)).groupBy("query_id").agg(F.count("*").alias("candidates")))


def _learned(s, d, name, model="gbt", m=15):
    return _held(s, ("model", d, name, model, m), lambda: learned.fit_position_model(_index(s, d, name), m, model))


def _knn_learned(s, d, model="gbt") -> DataFrame:
    ix = _index(s, d, "vec4")
    q = learned.initial_radius(ix, _learned(s, d, "vec4", model), _every(s, d, "vec4", k=10)).select("query_id", "q_obj", "k", "r0")
    return _rounded(search.knn_search(ix, q, starts="r0"))


for _model in ("gbt", "linear", "forest", "nearest"):
    _add(f"knn_learned_{_model}", lambda s, d, x=_model: _knn_learned(s, d, x), knn_sql("vec4", 10))
_add("knn_nolearn_vec4", lambda s, d: _rounded(search.knn_search(_index(s, d, "vec4"), _every(s, d, "vec4", k=10))), knn_sql("vec4", 10))


def _initial_radius(s, d) -> DataFrame:
    """The bound of the radius: never below the k-th true distance."""
    ix = _index(s, d, "vec4")
    q = learned.initial_radius(ix, _learned(s, d, "vec4"), _every(s, d, "vec4", k=10))
    true = scan.scan_knn(objects(s, d, "vec4"), _every(s, d, "vec4", k=10), L2).groupBy(F.col("query_id").alias("_q")).agg(F.max("dist").alias("kth"))
    return q.join(true, F.col("query_id") == F.col("_q")).select("query_id", "position", "r0", "kth", (F.col("r0") >= F.col("kth") - 1e-9).alias("safe"))


_add("initial_radius", _initial_radius)
_add("position_features", lambda s, d: learned.position_features(_index(s, d, "vec4"), learned.top_cover_pivots(_index(s, d, "vec4"), 5)))
_add("position_error", lambda s, d: s.createDataFrame(learned.position_error(_index(s, d, "vec4"), _learned(s, d, "vec4"))))
_add("tree_leaves", lambda s, d: _index(s, d, "vec4").objects.agg(F.count("*").alias("n"), F.countDistinct("leaf_pos").alias("leaves"), F.min("leaf_pos").alias("first"), F.max("leaf_pos").alias("last")),
     f"WITH {_ctes('vec4')} SELECT count(*) AS n, count(*) AS leaves, 0::BIGINT AS first, count(*) - 1 AS last FROM objs")
_add("tree_nodes", lambda s, d: _index(s, d, "vec4").nodes())
_add("tree_rows", lambda s, d: _index(s, d, "vec4").centers)
_add("tree_children", lambda s, d: tree.child_edges(_index(s, d, "vec4")))
_add("space_report", lambda s, d: tree.space_report(_held(s, ("routed", d), lambda: tree.build_routed(objects(s, d, "bits48"), HAMMING_BITS, 2_000, seed=7)) if _beyond(s, d, "bits48") else _index(s, d, "bits48")))
_add("trace_stats", lambda s, d: measures.trace_stats(_index(s, d, "vec2").objects))


def _routed_equals_local(s, d) -> DataFrame:
    a = _index(s, d, "words_fr").objects.select("obj_id", "leaf_pos", "parent_cp", "start_lev")
    b = tree.build_routed(objects(s, d, "words_fr"), EDIT, 200, seed=7).objects.select("obj_id", "leaf_pos", "parent_cp", "start_lev")
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differences"))


_add("build_routed_equals_local", _routed_equals_local, "SELECT 0::BIGINT AS differences")
_add("metric_axioms", lambda s, d: measures.check_metric(objects(s, d, "words_es"), EDIT), "SELECT 0::BIGINT AS identity, 0::BIGINT AS symmetry, 0::BIGINT AS triangle")
_first = "(SELECT * FROM objs ORDER BY ('0x' || substr(md5(obj_id::VARCHAR), 1, 15))::BIGINT, obj_id LIMIT {n})"
_add("intrinsic_dim", lambda s, d: measures.intrinsic_dim(objects(s, d, "vec4"), L2),
     f"""WITH {_ctes('vec4')}, f AS (SELECT * FROM {_first.format(n=100)}), p AS (SELECT list_distance(a.obj, b.obj) AS d FROM f a, f b WHERE a.obj_id < b.obj_id)
SELECT round(avg(d), 6) AS mu, round(var_pop(d), 6) AS var, round(avg(d) ** 2 / (2 * var_pop(d)), 4) AS dim FROM p""")
_add("lid_sample", lambda s, d: measures.local_dim(objects(s, d, "vec4"), L2),
     f"""WITH {_ctes('vec4')}, f AS (SELECT obj_id AS q, obj AS oq FROM {_first.format(n=10)}), n AS (SELECT q, list_distance(obj, oq) AS d, row_number() OVER (PARTITION BY q ORDER BY list_distance(obj, oq), obj_id) AS i FROM objs, f WHERE obj_id <> q),
t AS (SELECT q, d, max(d) OVER (PARTITION BY q) AS top FROM n WHERE i <= 20)
SELECT q AS obj_id, round(-count(*) / sum(ln(d / top)), 6) AS lid FROM t WHERE d > 0 AND top > d GROUP BY q""")
_add("max_distance", lambda s, d: scan.max_distance(objects(s, d, "words_es"), _every(s, d, "words_es"), EDIT), f"WITH {_ctes('words_es')} SELECT max(dist) AS max_dist FROM d")


def _sweep(s, d, name="words_es") -> DataFrame:
    """Answers and distance computations for radii from 2 % to all of the largest distance."""
    ix = _index(s, d, name)
    top = scan.max_distance(objects(s, d, name), _every(s, d, name), ix.metric).first()[0]
    out = None
    for share in (0.02, 0.04, 0.08, 0.16, 0.32, 0.5, 0.7, 1.0):
        raw = search.range_raw(ix, _every(s, d, name, r=share * top), with_distance=False)
        row = raw.agg(F.count("obj_id").alias("answers"), F.sum("n_dist").alias("n_dist")).select(F.lit(share).alias("share"), "answers", "n_dist")
        out = row if out is None else out.unionByName(row)
    return out


_add("range_radius_sweep_words_es", lambda s, d: _sweep(s, d).select("share", "answers"),
     f"WITH {_ctes('words_es')}, m AS (SELECT max(dist) AS top FROM d), r AS (SELECT unnest([0.02::DOUBLE, 0.04, 0.08, 0.16, 0.32, 0.5, 0.7, 1.0]) AS share) SELECT share, count(*) AS answers FROM d, m, r WHERE dist <= share * top GROUP BY share")
_add("cost_radius_sweep", lambda s, d: _sweep(s, d, "vec4"))


def _k_sweep(s, d) -> DataFrame:
    out = None
    for k in (5, 10, 20, 50, 100):
        a = search.knn_search(_index(s, d, "vec4"), _every(s, d, "vec4", k=k)).agg(F.lit(k).alias("k"), F.count("*").alias("n"), F.round(F.max("dist"), 6).alias("farthest"))
        out = a if out is None else out.unionByName(a)
    return out


_add("knn_k_sweep_vec4", _k_sweep, f"WITH {_ctes('vec4')}, r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, obj_id) AS i FROM d), k AS (SELECT unnest([5, 10, 20, 50, 100]) AS k) SELECT k, count(*) AS n, round(max(dist), 6) AS farthest FROM r, k WHERE i <= k GROUP BY k")


def _dealt(s, d, name) -> tuple[DataFrame, int]:
    """The objects with ``_part``, and the number of parts: 1, or so many that none has more objects than a tree may hold."""
    def make():
        objs, n = objects(s, d, name), 1
        most = objs.count()
        while most > tree.LOCAL_OBJECTS:
            n = max(n + 1, -(-most * n // tree.LOCAL_OBJECTS))
            most = objs.groupBy(F.pmod(F.xxhash64("obj_id"), F.lit(n))).count().agg(F.max("count")).first()[0]
        return tree._kept(objs.withColumn("_part", F.pmod(F.xxhash64("obj_id"), F.lit(n)))), n

    return _held(s, ("dealt", d, name), make)


def _part(s, d, name, i: int) -> DataFrame:
    dealt, n = _dealt(s, d, name)
    return dealt.where(F.col("_part") == i).drop("_part") if n > 1 else objects(s, d, name)


def _part_index(s, d, name, i: int, **options) -> tree.TreeIndex:
    """A tree over a part; over all objects where there is one part."""
    if _dealt(s, d, name)[1] == 1:
        return _index(s, d, name, **options)
    return _held(s, ("part", d, name, i, *sorted(options.items())), lambda: tree.build_local(_part(s, d, name, i), SETS[name][1], seed=7, **options))


#: Sets of the comparison of all methods.
COMPARED = ("num2", "vec4", "words_fr", "bits48")


def method_costs(s, d, name="num2", share=0.08, k=20) -> DataFrame:
    """Mean distance computations a query of every method beside the scan, for range queries and for nearest neighbours."""
    m, objs = SETS[name][1], objects(s, d, name)
    top = scan.max_distance(objs, _every(s, d, name), m).first()[0]
    q = _every(s, d, name, r=share * (top or 0.0), k=k)
    parts = {}
    for i in range(_dealt(s, d, name)[1]):  # every query asks every part
        asked = lambda key, raw: parts.setdefault(key, []).append(search.costs(raw))
        for label, rules in (("tree", search.ALL), ("tree_mtree_rules", search.MTREE)):
            ix = _part_index(s, d, name, i)
            asked((label, "range"), search.range_raw(ix, q, rules, with_distance=False))
            asked((label, "knn"), search.knn_raw(ix, q, rules))
        for f in FAMILIES:
            fam = _held(s, ("family", d, name, f, *(() if _dealt(s, d, name)[1] == 1 else (i,))), lambda f=f, i=i: Family(_part(s, d, name, i), m, f))
            asked((f, "range"), fam.range_raw(q))
            asked((f, "knn"), fam.knn_raw(q))
    out = None
    for (label, kind), costs in parts.items():
        total = costs[0] if len(costs) == 1 else reduce(DataFrame.unionByName, costs).groupBy("query_id").agg(F.sum("n_dist").alias("n_dist"))
        row = total.agg(F.lit(label).alias("method"), F.lit(kind).alias("kind"), F.avg("n_dist").alias("n_dist"))
        out = row if out is None else out.unionByName(row)
    every = objs.agg(F.lit("scan").alias("method"), F.count("*").cast("double").alias("n_dist")).withColumn("kind", F.explode(F.array(F.lit("range"), F.lit("knn"))))
    return out.unionByName(every).withColumn("data", F.lit(name))


def _all_costs(s, d) -> DataFrame:
    """Of every compared set; computed once a session."""
    def make():
        out = None
        for name in COMPARED:
            t = method_costs(s, d, name)
            out = t if out is None else out.unionByName(t)
        return tree._kept(out)

    return _held(s, ("costs", d), make)


_add("cost_distances", lambda s, d: measures.compare(_all_costs(s, d), "tree", ["data", "kind"], "n_dist"))
_add("best_existing", lambda s, d: measures.best_of(_all_costs(s, d).where("method not like 'tree%' and method <> 'scan'"), ["data", "kind"], "n_dist"))


def _rule_costs(s, d) -> DataFrame:
    """Mean distance computations a query with all rules, without one, with the M-tree's and with none."""
    sets = {"all": search.ALL, "mtree": search.MTREE, "none": frozenset(), **{f"without {x}": search.ALL - {x} for x in sorted(search.ALL)}}
    out = None
    for name, r, k in (("words_es", 2.0, 10), ("vec4", 0.16, 10)):
        ix, q = _index(s, d, name), _every(s, d, name, r=r, k=k)
        for label, rules in sets.items():
            for kind, raw in (("range", search.range_raw(ix, q, rules, with_distance=False)), ("knn", search.knn_raw(ix, q, rules))):
                row = search.costs(raw).agg(F.lit(name).alias("data"), F.lit(kind).alias("kind"), F.lit(label).alias("rules"), F.avg("n_dist").alias("n_dist"))
                out = row if out is None else out.unionByName(row)
    return out


_add("cost_rules", _rule_costs)


def _contractive(s, d, mode: str, asked: DataFrame) -> DataFrame:
    ix = _index(s, d, "vec2")
    sr = search.searcher(ix)
    stretch = measures.theory_stretch(len(sr.ids)) if mode == "theory" else _held(s, ("stretch", d), lambda: measures.tree_stretch(sr))
    sent = ix.stats["sent"]

    def run(batches):
        import numpy as np
        import pandas as pd

        x = sent.value
        row = {int(i): r for r, i in enumerate(x.ids)}
        for b in batches:
            frames = []
            for q, r in zip(b["query_id"], b["r"], strict=True):
                rows, dist, n = measures.contractive_range(x, row[int(q)], float(r), stretch)
                frames.append(pd.DataFrame({"query_id": q, "obj_id": np.append(x.ids[rows], -1), "dist": np.append(dist, float(n))}))
            yield pd.concat(frames) if frames else pd.DataFrame(columns=["query_id", "obj_id", "dist"])

    return asked.select("query_id", "r").mapInPandas(run, "query_id long, obj_id long, dist double")


_add("range_contractive_measured", lambda s, d: _rounded(_contractive(s, d, "measured", _every(s, d, "vec2", r=0.05)).where("obj_id >= 0")), range_sql("vec2", 0.05))
def _contractive_recall(s, d) -> DataFrame:
    """Candidates of the theoretical stretch for each query, and the share of the scan's answers among them."""
    asked = _every(s, d, "vec2", rows=False, r=0.05)
    got = _contractive(s, d, "theory", asked).groupBy("query_id").agg(F.max(F.when(F.col("obj_id") < 0, F.col("dist"))).cast("long").alias("candidates"), F.count_if(F.col("obj_id") >= 0).alias("found"))
    true = scan.scan_range(objects(s, d, "vec2"), asked, L2).groupBy(F.col("query_id").alias("_q")).agg(F.count("*").alias("answers"))
    return got.join(true, F.col("query_id") == F.col("_q")).select("query_id", "candidates", "found", "answers", (F.col("found") / F.col("answers")).alias("recall"))


_add("range_contractive_theory", _contractive_recall)


def _pages(s, d) -> DataFrame:
    """Pages of 4 KB that range and nearest-neighbour search read through a cache of 256 KB, beside those of a scan."""
    out = None
    for name, width in (("vec4", 4 * 8 + 8), ("words_es", 24), ("bits48", 16)):
        n = _dealt(s, d, name)[1]
        for kind, q in (("range", _every(s, d, name, r=RADIUS[name] if name != "bits48" else 8.0)), ("knn", _every(s, d, name, k=20))):
            t = reduce(DataFrame.unionByName, [search.page_trace(_part_index(s, d, name, i, page=16), q, width) for i in range(n)])
            if n > 1:  # every query reads pages of every part
                t = t.groupBy("query_id").agg(*[F.sum(c).alias(c) for c in ("n_dist", "pages", "scan_pages")])
            t = t.select(F.lit(name).alias("data"), F.lit(kind).alias("kind"), "*")
            out = t if out is None else out.unionByName(t)
    return out


_add("cost_pages", _pages)
_geometry = lambda beta=0.75, top=1.0: LevelGeometry(beta, top)


_add("classic_hst_centers", lambda s, d: blocks.classic_hst(objects(s, d, "vec2"), L2, _geometry(), 5),
     f"""WITH {_ctes('vec2')}, f AS (SELECT *, ('0x' || substr(md5(obj_id::VARCHAR), 1, 15))::BIGINT AS prio FROM objs),
l AS (SELECT unnest(range(1, 6)) AS level), p AS (SELECT a.obj_id, b.obj_id AS center, b.prio, list_distance(a.obj, b.obj) AS d FROM f a, f b)
SELECT obj_id, level::INT AS level, arg_min(center, prio) AS center FROM p, l WHERE d <= 0.75 * 2.0 ** (1 - level) GROUP BY obj_id, level""")


def _hst_distance(s, d) -> DataFrame:
    """Tree distance of every object to the first one: by the last level down to which both have the same centers; below level 1, that of the whole set."""
    c = blocks.classic_hst(objects(s, d, "vec2"), L2, _geometry(), 5)
    first = objects(s, d, "vec2").orderBy("prio", "obj_id").limit(1).select(F.col("obj_id").alias("_f"))
    own = c.join(F.broadcast(first), F.col("obj_id") == F.col("_f")).select(F.col("level").alias("_l"), F.col("center").alias("_c"))
    parted = c.join(F.broadcast(own), F.col("level") == F.col("_l"), "left").groupBy("obj_id").agg(F.coalesce(F.min(F.when(F.col("_c").isNull() | (F.col("center") != F.col("_c")), F.col("level"))), F.lit(6)).alias("_p"))
    level = F.greatest(F.col("_p") - 1, F.lit(1))
    return parted.select("obj_id", level.cast("int").alias("level"), F.round(F.lit(2 * 0.75) * F.pow(F.lit(2.0), 1 - level) * (2 - F.pow(F.lit(2.0), level - 5)), 6).alias("tree_distance"))


_add("classic_hst_distance", _hst_distance,
     f"""WITH c AS ({ORACLE['classic_hst_centers']}), o AS (SELECT DISTINCT obj_id FROM c), f AS (SELECT obj_id FROM o ORDER BY ('0x' || substr(md5(obj_id::VARCHAR), 1, 15))::BIGINT, obj_id LIMIT 1),
own AS (SELECT level, center FROM c WHERE obj_id IN (SELECT obj_id FROM f)), p AS (SELECT obj_id, greatest(coalesce(min(level) FILTER (own.center IS NULL OR own.center <> c.center), 6) - 1, 1)::INT AS level FROM c LEFT JOIN own USING (level) GROUP BY obj_id)
SELECT obj_id, level, round(2 * 0.75 * 2.0 ** (1 - level) * (2 - 2.0 ** (level - 5)), 6) AS tree_distance FROM p""")


def _root_levels(s, d) -> DataFrame:
    objs = objects(s, d, "bits48")
    _, obj, top = tree.root_scan(objs, HAMMING_BITS)
    g = LevelGeometry(0.75, top)
    dist = HAMMING_BITS.expr(F.col("obj"), F.lit(obj))
    level = F.greatest(F.lit(1), F.floor(1 + F.log2(F.lit(g.top) / dist)))
    return objs.where(dist > 0).groupBy(level.cast("int").alias("level")).agg(F.count("*").alias("n"))


_add("root_ball_levels", _root_levels,
     f"""WITH {_ctes('bits48')}, r AS (SELECT obj AS o FROM {_first.format(n=1)}), x AS (SELECT bit_count(xor(obj, o)) AS dist FROM objs, r), m AS (SELECT 0.75 * 2.0 ** ceil(log2(max(dist))) AS w FROM x)
SELECT greatest(1, floor(1 + log2(w / dist)))::INT AS level, count(*) AS n FROM x, m WHERE dist > 0 GROUP BY 1""")
_pivots_sql = "pv AS (SELECT obj AS p, row_number() OVER (ORDER BY ('0x' || substr(md5(obj_id::VARCHAR), 1, 15))::BIGINT, obj_id) - 1 AS i FROM {t})"
_add("lipschitz_single", lambda s, d: lipschitz.pivot_coords(objects(s, d, "vec4"), lipschitz.random_pivots(objects(s, d, "vec4"), 4), L2).select("obj_id", *[F.round(F.col("coords")[i], 6).alias(f"c{i}") for i in range(4)]),
     f"WITH {_ctes('vec4')}, {_pivots_sql.format(t=_first.format(n=4))} SELECT obj_id, {', '.join(f'round(max(list_distance(obj, p)) FILTER (i = {i}), 6) AS c{i}' for i in range(4))} FROM objs, pv GROUP BY obj_id")


def _set_coords(s, d) -> DataFrame:
    objs = objects(s, d, "vec2")
    return blocks.set_coords(objs, lipschitz.log_squared_sets(objs), L2)


_add("lipschitz_sets", _set_coords)


def _pair_report(s, d) -> DataFrame:
    objs = objects(s, d, "vec2")
    return blocks.pair_report(objs, lipschitz.pivot_coords(objs, lipschitz.random_pivots(objs, 3), L2), L2)


_pairs_sql = f"""WITH {_ctes('vec2')}, {_pivots_sql.format(t=_first.format(n=3))}, c AS (SELECT obj_id, obj, list(list_distance(obj, p) ORDER BY i) AS c FROM objs, pv GROUP BY 1, 2),
p AS (SELECT list_distance(a.obj, b.obj) AS dist, greatest(abs(a.c[1] - b.c[1]), abs(a.c[2] - b.c[2]), abs(a.c[3] - b.c[3])) AS emb FROM c a, c b WHERE a.obj_id < b.obj_id)"""
_add("contraction_check", lambda s, d: _pair_report(s, d).select("pairs", "violations"), f"{_pairs_sql} SELECT count(*) AS pairs, count(*) FILTER (emb > dist + 1e-9) AS violations FROM p")
_add("embedding_distortion", lambda s, d: _pair_report(s, d).select(F.round("distortion", 3).alias("distortion")), f"{_pairs_sql} SELECT round(max(dist / emb), 3) AS distortion FROM p WHERE dist > 0")


def _lipschitz_dilemma(s, d) -> DataFrame:
    """Candidates before refinement for growing numbers of pivots."""
    out = None
    for m in (1, 2, 4, 8, 16):
        t = lipschitz.PivotTable(objects(s, d, "vec4"), L2, m, "random")
        row = t.candidates(_every(s, d, "vec4", r=0.16)).agg(F.lit(m).alias("pivots"), F.count("*").alias("candidates"))
        out = row if out is None else out.unionByName(row)
    return out


_dilemma = " UNION ALL ".join(
    f"SELECT {m} AS pivots, count(*) AS candidates FROM (SELECT query_id, o.obj_id FROM objs o, q, pv WHERE i < {m} GROUP BY 1, 2, q_obj, o.obj HAVING max(abs(list_distance(o.obj, p) - list_distance(q_obj, p))) <= 0.16 + 1e-9)" for m in (1, 2, 4, 8, 16))
_add("lipschitz_dilemma", _lipschitz_dilemma, f"WITH {_ctes('vec4')}, {_pivots_sql.format(t=_first.format(n=16))} {_dilemma}")
_add("planner_choice", lambda s, d: s.createDataFrame([(n, choose(objects(s, d, n), SETS[n][1])) for n in ("vec64", "vec4", "words_es")], "data string, plan string"))


# joins, reports and functions around a search
_add("range_join_words_es", lambda s, d: _rounded(expand_members(scan.edit1_join(objects(s, d, "words_es"), _every(s, d, "words_es", 1), EDIT), objects(s, d, "words_es"))),
     f"WITH w AS ({SETS['words_es'][2]}) SELECT a.id AS query_id, b.id AS obj_id, levenshtein(a.obj, b.obj)::DOUBLE AS dist FROM w a JOIN w b ON length(b.obj) BETWEEN length(a.obj) - 1 AND length(a.obj) + 1 WHERE levenshtein(a.obj, b.obj) <= 1")
_add("knn_join_vec4", lambda s, d: _rounded(search.knn_search(_index(s, d, "vec4"), _every(s, d, "vec4", 1, k=3))), knn_sql("vec4", 3, 1))
_add("hybrid_filter_then_search", lambda s, d: _rounded(search.range_search(_index(s, d, "vec4"), _every(s, d, "vec4", r=0.2)).join(fixtures.table(s, d, "embeddings").where("label < 5").select("vec_id"), F.col("obj_id") == F.col("vec_id"), "left_semi")),
     f"WITH {_ctes('vec4')} SELECT query_id, obj_id, round(dist, 6) AS dist FROM d JOIN embeddings ON vec_id = obj_id WHERE label < 5 AND dist <= 0.2")
_ans = f"WITH {_ctes('acctbal')}, a AS (SELECT * FROM d WHERE dist <= 5)"
_balances = lambda s, d: _range(s, d, "acctbal", 5.0)
_others = lambda s, d: _balances(s, d).where("obj_id <> query_id")
_add("answers_semi", lambda s, d: _every(s, d, "acctbal").join(_others(s, d), "query_id", "left_semi").select("query_id"), f"{_ans} SELECT query_id FROM q WHERE query_id IN (SELECT query_id FROM a WHERE obj_id <> query_id)")
_add("answers_anti", lambda s, d: _every(s, d, "acctbal").join(_others(s, d), "query_id", "left_anti").select("query_id"), f"{_ans} SELECT query_id FROM q WHERE query_id NOT IN (SELECT query_id FROM a WHERE obj_id <> query_id)")
_add("answers_full_outer", lambda s, d: measures.exactness(_balances(s, d), scan.scan_range(objects(s, d, "acctbal"), _every(s, d, "acctbal", r=5.0), ABS_DIFF)), f"{_ans} SELECT count(*) AS both, 0::BIGINT AS missing, 0::BIGINT AS spurious FROM a")


def _with_segments(s, d) -> DataFrame:
    c = fixtures.table(s, d, "customer").select(F.col("c_custkey").alias("_c"), "c_mktsegment", "c_nationkey")
    n = fixtures.table(s, d, "nation").select("n_nationkey", "n_regionkey")
    return _balances(s, d).join(c, F.col("obj_id") == F.col("_c")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))


_joined = "FROM a JOIN customer ON c_custkey = obj_id JOIN nation ON n_nationkey = c_nationkey"
for _kind, _spark in (("rollup", lambda t: t.rollup("n_regionkey", "c_mktsegment")), ("cube", lambda t: t.cube("n_regionkey", "c_mktsegment")), ("grouping_sets", lambda t: t.groupingSets([[F.col("n_regionkey")], [F.col("c_mktsegment")]], "n_regionkey", "c_mktsegment"))):
    _sql = {"rollup": "ROLLUP (n_regionkey, c_mktsegment)", "cube": "CUBE (n_regionkey, c_mktsegment)", "grouping_sets": "GROUPING SETS ((n_regionkey), (c_mktsegment))"}[_kind]
    _add(f"answers_{_kind}", lambda s, d, f=_spark: f(_with_segments(s, d)).agg(F.count("*").alias("n"), F.round(F.max("dist"), 6).alias("farthest")).withColumns({c: F.coalesce(F.col(c).cast("string"), F.lit("all")) for c in ("n_regionkey", "c_mktsegment")}), f"{_ans} SELECT coalesce(n_regionkey::VARCHAR, 'all') AS n_regionkey, coalesce(c_mktsegment, 'all') AS c_mktsegment, count(*) AS n, round(max(dist), 6) AS farthest {_joined} GROUP BY {_sql.replace("n_regionkey", "nation.n_regionkey").replace("c_mktsegment", "customer.c_mktsegment")}")
_w = lambda: Window.partitionBy("query_id").orderBy("dist", "obj_id")
_add("answers_rank_windows", lambda s, d: _rounded(_balances(s, d).select("query_id", "obj_id", "dist", F.rank().over(Window.partitionBy("query_id").orderBy("dist")).alias("rk"), F.dense_rank().over(Window.partitionBy("query_id").orderBy("dist")).alias("dr"), F.ntile(4).over(_w()).alias("quarter"))),
     f"{_ans} SELECT query_id, obj_id, round(dist, 6) AS dist, (rank() OVER (PARTITION BY query_id ORDER BY dist))::INT AS rk, (dense_rank() OVER (PARTITION BY query_id ORDER BY dist))::INT AS dr, (ntile(4) OVER (PARTITION BY query_id ORDER BY dist, obj_id))::INT AS quarter FROM a")
_add("answers_running_window", lambda s, d: _balances(s, d).select("query_id", "obj_id", F.round(F.sum("dist").over(_w().rowsBetween(Window.unboundedPreceding, 0)), 4).alias("run")),
     f"{_ans} SELECT query_id, obj_id, round(sum(dist) OVER (PARTITION BY query_id ORDER BY dist, obj_id ROWS UNBOUNDED PRECEDING), 4) AS run FROM a")
_add("answers_topk_global", lambda s, d: _rounded(_others(s, d).orderBy("dist", "query_id", "obj_id").limit(10)), f"{_ans} SELECT query_id, obj_id, round(dist, 6) AS dist FROM a WHERE obj_id <> query_id ORDER BY a.dist, query_id, obj_id LIMIT 10")
_ids = lambda t: t.select("query_id", "obj_id")
_add("answers_intersect", lambda s, d: _ids(_balances(s, d)).intersect(_ids(_others(s, d))), f"{_ans} SELECT query_id, obj_id FROM a WHERE obj_id <> query_id")
_add("answers_except", lambda s, d: _ids(_balances(s, d)).exceptAll(_ids(_others(s, d))), f"{_ans} SELECT query_id, obj_id FROM a WHERE obj_id = query_id")
_add("answers_members", lambda s, d: expand_members(_ids(_balances(s, d)), objects(s, d, "acctbal")), f"{_ans} SELECT a.query_id, c_custkey AS obj_id FROM a JOIN objs USING (obj_id) JOIN customer ON c_acctbal::DOUBLE = objs.obj")
_add("json_props", lambda s, d: fixtures.events2(s, d).groupBy(F.col("obj")[1].alias("k")).agg(F.count("*").alias("n")), "SELECT coalesce((props::JSON ->> '$.k')::DOUBLE, 0) AS k, count(*) AS n FROM events GROUP BY 1")
_add("date_buckets", lambda s, d: fixtures.table(s, d, "events").groupBy(F.date_trunc("hour", "ts").alias("hour")).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")), "SELECT date_trunc('hour', ts) AS hour, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
_add("word_lengths", lambda s, d: objects(s, d, "words_es").groupBy(F.length("obj").alias("len")).agg(F.count("*").alias("n")), f"WITH {_ctes('words_es')} SELECT length(obj)::INT AS len, count(*) AS n FROM objs GROUP BY 1")


def _user_metric(s, d) -> DataFrame:
    gap = register_metric("capped_gap", lambda a, b: min(abs(a - b), 1000.0), "double")
    ix = _held(s, ("user", d), lambda: tree.build_local(objects(s, d, "acctbal"), gap, seed=7))
    return _rounded(search.range_search(ix, _every(s, d, "acctbal", r=120.0)))


_add("udf_metric", _user_metric, f"WITH {_ctes('acctbal')} SELECT query_id, obj_id, round(least(dist, 1000.0), 6) AS dist FROM d WHERE least(dist, 1000.0) <= 120")


def _events(s, d) -> DataFrame:
    return fixtures.events2(s, d).select(F.col("id").alias("query_id"), F.col("ts").cast("timestamp").alias("ts"), "user_id", F.col("obj").alias("q_obj"))


def _stream(s, d, shape, mode="complete") -> DataFrame:
    """Events as a stream of files, each matched with twenty reference values, counted by windows."""
    folder = f"{tree.shared_dir(s)}/stream-{random.getrandbits(64):x}"
    _events(s, d).repartition(4).write.parquet(f"{folder}/in")
    raw = streams.file_stream(s, f"{folder}/in", _events(s, d).schema, 100)
    refs = s.range(20).select(F.col("id").alias("obj_id"), F.array((F.col("id") * 10).cast("double"), F.lit(5.0)).alias("obj"))
    return streams.run_once(shape(streams.match_stream(raw, refs, L2, 10.0)), folder, mode)


_matched = "WITH e AS (SELECT event_id, ts, user_id, value, coalesce((props::JSON ->> '$.k')::DOUBLE, 0) AS k FROM events), m AS (SELECT e.*, i FROM e, (SELECT unnest(range(20)) AS i) WHERE sqrt((value - 10.0 * i) ** 2 + (k - 5.0) ** 2) <= 10)"
_add("stream_tumbling", lambda s, d: _stream(s, d, lambda m: streams.tumbling(m, "6 hours")).groupBy().agg(F.count("*").alias("windows"), F.sum("n").alias("matches")),
     f"{_matched} SELECT count(DISTINCT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01')) AS windows, count(*) AS matches FROM m")
_add("stream_sliding", lambda s, d: _stream(s, d, lambda m: streams.sliding(m, "6 hours", "3 hours")).groupBy().agg(F.sum("n").alias("matches")), f"{_matched} SELECT 2 * count(*) AS matches FROM m")
_add("nearest_previous_event", lambda s, d: streams.nearest_previous(fixtures.events2(s, d).withColumnRenamed("id", "event_id"), 5, L2.expr).select("event_id", F.round("dist", 6).alias("dist")),
     """WITH e AS (SELECT event_id, ts, user_id, value::DOUBLE AS v, coalesce((props::JSON ->> '$.k')::DOUBLE, 0) AS k, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS i FROM events)
SELECT a.event_id, round(min(sqrt((a.v - b.v) ** 2 + (a.k - b.k) ** 2)), 6) AS dist FROM e a LEFT JOIN e b ON a.user_id = b.user_id AND b.i < a.i AND b.i >= a.i - 5 GROUP BY a.event_id""")


_add("range_frontier_sql", lambda s, d: _rounded(frontier.frontier_range(_index(s, d, "words_es"), _every(s, d, "words_es", r=2.0))), range_sql("words_es", 2.0))
_add("node_distortion", lambda s, d: frontier.node_distortion(_index(s, d, "vec2")))
_add("expected_distortion", lambda s, d: blocks.expected_distortion(objects(s, d, "vec2"), L2))
_add("beta_costs", lambda s, d: s.createDataFrame(frontier.beta_costs(objects(s, d, "bits48"), HAMMING_BITS)))


def _tune_m(s, d) -> DataFrame:
    """Distance computations of nearest-neighbour search for several numbers of feature objects."""
    ix, out = _index(s, d, "vec4"), None
    for m in (2, 4, 8, 15):
        q = learned.initial_radius(ix, _learned(s, d, "vec4", "gbt", m), _every(s, d, "vec4", k=10)).select("query_id", "q_obj", "k", "r0")
        row = search.costs(search.knn_raw(ix, q, starts="r0")).agg(F.lit(m).alias("m"), F.avg("n_dist").alias("n_dist"))
        out = row if out is None else out.unionByName(row)
    return out


_add("tune_m", _tune_m)


def _udtf(s, d) -> DataFrame:
    sql_surface.register(s, "words_es", _index(s, d, "words_es"), "string")
    asked = _every(s, d, "words_es", r=2.0)
    asked.createOrReplaceTempView("asked_words")
    return _rounded(s.sql("SELECT query_id, t.obj_id, t.dist FROM asked_words, LATERAL words_es_range(q_obj, r) t"))


_add("udtf_range", _udtf, range_sql("words_es", 2.0))


def _medoid(s, d) -> DataFrame:
    """Of the vectors of a label, the one with the least sum of distances; a grouped aggregate on Arrow batches."""
    import numpy as np
    import pandas as pd

    def medoid(ids: pd.Series, objs: pd.Series) -> int:
        x = np.array(objs.tolist(), float)
        sums = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2)).sum(axis=1)
        return int(ids.iloc[np.lexsort((ids.to_numpy(), np.round(sums, 9)))[0]])

    medoid.__annotations__ = {"ids": pd.Series, "objs": pd.Series, "return": int}
    agg = F.pandas_udf(medoid, "long")
    v = fixtures.vectors(s, d, 2).join(fixtures.table(s, d, "embeddings").select(F.col("vec_id").alias("_v"), "label"), F.col("id") == F.col("_v"))
    return v.groupBy("label").agg(agg("id", "obj").alias("medoid"))


_add("udaf_medoid", _medoid,
     """WITH v AS (SELECT vec_id, label, list_slice(embedding::DOUBLE[], 1, 2) AS o FROM embeddings), t AS (SELECT a.label, a.vec_id, round(sum(list_distance(a.o, b.o)), 9) AS t FROM v a JOIN v b ON a.label = b.label GROUP BY 1, 2)
SELECT label, arg_min(vec_id, struct_pack(t := t, v := vec_id)) AS medoid FROM t GROUP BY label""")
_add("self_join_bits48", lambda s, d: _rounded(scan.hamming_join(objects(s, d, "bits48").select(F.explode("members").alias("obj_id"), "obj"), 9)),
     f"WITH w AS ({SETS['bits48'][2]}) SELECT a.id AS query_id, b.id AS obj_id, bit_count(xor(a.obj, b.obj))::DOUBLE AS dist FROM w a JOIN w b ON a.id <> b.id WHERE bit_count(xor(a.obj, b.obj)) <= 9")
_add("first_level_siblings", lambda s, d: _index(s, d, "vec2").centers.where((F.col("parent_cp") == _index(s, d, "vec2").root_id) & (F.col("start_lev") == 1)).select("cp_id", "dis2cp", "l"))
_add("answers_lag", lambda s, d: _balances(s, d).select("query_id", "obj_id", F.round(F.col("dist") - F.lag("dist").over(_w()), 6).alias("gap"), F.coalesce(F.lead("obj_id").over(_w()), F.lit(-1)).alias("next_obj")),
     f"{_ans} SELECT query_id, obj_id, round(dist - lag(dist) OVER w, 6) AS gap, coalesce(lead(obj_id) OVER w, -1) AS next_obj FROM a WINDOW w AS (PARTITION BY query_id ORDER BY dist, obj_id)")
_add("answers_union", lambda s, d: _ids(_balances(s, d)).unionByName(_ids(_others(s, d))).distinct(), f"{_ans} SELECT query_id, obj_id FROM a UNION SELECT query_id, obj_id FROM a WHERE obj_id <> query_id")
_add("bit_ops", lambda s, d: objects(s, d, "bits48").groupBy(F.bit_count("obj").alias("ones")).agg(F.count("*").alias("n")), f"WITH {_ctes('bits48')} SELECT bit_count(obj)::INT AS ones, count(*) AS n FROM objs GROUP BY 1")
_add("array_ops", lambda s, d: objects(s, d, "vec4").select("obj_id", F.round(F.array_max("obj"), 6).alias("top"), F.round(F.aggregate("obj", F.lit(0.0), lambda a, x: a + x), 6).alias("total"), F.size(F.filter("obj", lambda x: x > 0)).alias("positive")),
     f"WITH {_ctes('vec4')} SELECT obj_id, round(list_max(obj), 6) AS top, round(list_sum(obj), 6) AS total, len(list_filter(obj, lambda x: x > 0))::INT AS positive FROM objs")
_add("distinct_exact", lambda s, d: fixtures.table(s, d, "orders").agg(F.count_distinct("o_custkey").alias("customers")), "SELECT count(DISTINCT o_custkey) AS customers FROM orders")
_add("distinct_approx", lambda s, d: fixtures.table(s, d, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("customers")))


def _as_of(s, d) -> DataFrame:
    """Each event with its user's last earlier event of a value above 50."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return fixtures.table(s, d, "events").select("event_id", F.last(F.when(F.col("value") > 50, F.col("event_id")), ignorenulls=True).over(w).alias("reference")).fillna(-1, ["reference"])


_add("asof_reference_event", _as_of,
     "SELECT event_id, coalesce(last_value(CASE WHEN value > 50 THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) AS reference FROM events")


def _intervals(s, d) -> DataFrame:
    """Pairs of a user's events within an hour: an equi-join on user and hour bin, then the exact bound."""
    e = fixtures.table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    hour = 3_600_000_000
    a = e.withColumn("bin", F.floor(F.col("t") / hour))
    b = e.select(F.col("event_id").alias("other"), F.col("user_id").alias("u2"), F.col("t").alias("t2"), F.explode(F.array(F.floor(F.col("t") / hour), F.floor(F.col("t") / hour) - 1)).alias("bin2"))
    return a.join(b, (F.col("user_id") == F.col("u2")) & (F.col("bin") == F.col("bin2")) & (F.col("t2") - F.col("t")).between(0, hour) & (F.col("event_id") != F.col("other"))).agg(F.count("*").alias("pairs"))


_add("interval_join_events", _intervals, "SELECT count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR AND a.event_id <> b.event_id")
_add("stream_session", lambda s, d: _stream(s, d, lambda m: streams.sessions(m, "30 minutes")).groupBy().agg(F.sum("n").alias("matches")), f"{_matched} SELECT count(*) AS matches FROM m")
_add("stream_range_events", lambda s, d: _rounded(_stream(s, d, lambda m: m, "append")).select("query_id", "obj_id", "dist"),
     f"{_matched} SELECT event_id AS query_id, i AS obj_id, round(sqrt((value - 10.0 * i) ** 2 + (k - 5.0) ** 2), 6) AS dist FROM m")


def _worked_example(s, d) -> DataFrame:
    """Edit distances of the six sequences, and the weights of the levels for beta 0.97."""
    o = fixtures.dna6(s)
    pairs = o.toDF("a", "oa").join(o.toDF("b", "ob"), F.col("a") < F.col("b")).select("a", "b", EDIT.expr(F.col("oa"), F.col("ob")).alias("dist"))
    g = LevelGeometry(0.97, 5.0)
    return pairs.withColumn("w1", F.lit(g.top)).withColumn("w2", F.lit(float(g.w(2))))


_dna = ", ".join(f"({i}, '{x}')" for i, x in enumerate(fixtures.DNA))
_add("worked_example", _worked_example, f"WITH o(i, x) AS (VALUES {_dna}) SELECT a.i::BIGINT AS a, b.i::BIGINT AS b, levenshtein(a.x, b.x)::DOUBLE AS dist, 7.76::DOUBLE AS w1, 3.88::DOUBLE AS w2 FROM o a, o b WHERE a.i < b.i")


def _contractive_knn(s, d) -> DataFrame:
    """Nearest objects by tree distances over the stretch of all pairs of the index; a query that is indexed gets exact answers."""
    ix = _index(s, d, "vec2")
    stretch = _held(s, ("stretch", d), lambda: measures.tree_stretch(search.searcher(ix)))
    raw = contractive.contractive_raw(ix, _every(s, d, "vec2", k=10), stretch)
    return _rounded(search.ranked(raw.where("obj_id is not null").select("query_id", "obj_id", "dist")))


_add("knn_contractive_measured", _contractive_knn, knn_sql("vec2", 10))


def _contractive_outside(s, d) -> DataFrame:
    """Queries that are no objects of the index: candidates and recall of the measured stretch."""
    ix = _index(s, d, "vec2")
    stretch = _held(s, ("stretch", d), lambda: measures.tree_stretch(search.searcher(ix)))
    asked = _every(s, d, "vec2", rows=False, r=0.05).withColumn("q_obj", F.transform("q_obj", lambda x: x * 1.01 + 0.001))
    raw = contractive.contractive_raw(ix, asked, stretch)
    got = raw.groupBy("query_id").agg(F.sum("n_dist").alias("n_dist"), F.count("obj_id").alias("found"))
    true = scan.scan_range(objects(s, d, "vec2"), asked, L2).groupBy(F.col("query_id").alias("_q")).agg(F.count("*").alias("answers"))
    return got.join(true, F.col("query_id") == F.col("_q"), "left").select("query_id", "n_dist", "found", F.coalesce("answers", F.lit(0)).alias("answers"))


_add("range_contractive_outside", _contractive_outside)
_add("range_paged_words_es", lambda s, d: _rounded(search.range_search(_index(s, d, "words_es", page=16), _every(s, d, "words_es", r=2.0))), range_sql("words_es", 2.0))


def _appended(s, d) -> DataFrame:
    """Rings over one half of the objects, the other half appended."""
    o = objects(s, d, "words_es")
    ix = rings.append_objects(rings.build_rings(o.where("obj_id % 2 = 0"), EDIT, 256, seed=7), o.where("obj_id % 2 <> 0"))
    return _rounded(rings.rings_range(ix, _every(s, d, "words_es", r=2.0)))


_add("range_after_append", _appended, range_sql("words_es", 2.0))
_add("range_join_two_tables", lambda s, d: _rounded(scan.edit1_join(objects(s, d, "words_es"), _every(s, d, "words_fr", 1), EDIT)),
     f"WITH w AS ({SETS['words_es'][2]}), q AS ({SETS['words_fr'][2]}) SELECT q.id AS query_id, w.id AS obj_id, levenshtein(w.obj, q.obj)::DOUBLE AS dist FROM q JOIN w ON length(w.obj) BETWEEN length(q.obj) - 1 AND length(q.obj) + 1 WHERE levenshtein(w.obj, q.obj) <= 1")
_add("knn_join_two_tables", lambda s, d: _rounded(rings.rings_knn(_rings(s, d, "num2"), _events(s, d).select("query_id", "q_obj").withColumn("k", F.lit(3)))),
     f"""WITH objs AS ({_NUM2}), q AS (SELECT event_id AS query_id, [value::DOUBLE, coalesce((props::JSON ->> '$.k')::DOUBLE, 0)] AS q_obj FROM events),
d AS (SELECT query_id, id AS obj_id, list_distance(obj, q_obj) AS dist FROM objs, q)
SELECT query_id, obj_id, round(dist, 6) AS dist, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, obj_id) AS rank FROM d) WHERE rank <= 3""")
for _p, _emb in (("L1", "(abs(a.c[1] - b.c[1]) + abs(a.c[2] - b.c[2]) + abs(a.c[3] - b.c[3])) / 3"), ("L2", "sqrt(((a.c[1] - b.c[1]) ** 2 + (a.c[2] - b.c[2]) ** 2 + (a.c[3] - b.c[3]) ** 2) / 3)")):
    _sql = _pairs_sql.replace("greatest(abs(a.c[1] - b.c[1]), abs(a.c[2] - b.c[2]), abs(a.c[3] - b.c[3]))", _emb)
    _add(f"contraction_check_{_p.lower()}", lambda s, d, p=_p: blocks.pair_report(objects(s, d, "vec2"), lipschitz.pivot_coords(objects(s, d, "vec2"), lipschitz.random_pivots(objects(s, d, "vec2"), 3), L2), L2, p).select("pairs", "violations", F.round("distortion", 3).alias("distortion")),
         f"{_sql} SELECT count(*) AS pairs, count(*) FILTER (emb > dist + 1e-9) AS violations, round(max(dist / emb), 3) AS distortion FROM p")


def _by_components(s, d) -> DataFrame:
    """Principal components as a filter (a projection never lengthens a distance), then the true distance."""
    c = _held(s, ("pca", d), lambda: tree._kept(lipschitz.pca_coords(objects(s, d, "vec64"), 8).select("obj_id", "obj", "coords")))
    asked = _every(s, d, "vec64", r=RADIUS["vec64"]).join(c.select(F.col("obj").alias("_o"), F.col("coords").alias("q_coords")), F.col("q_obj") == F.col("_o")).drop("_o")
    near = c.join(F.broadcast(asked), L2.expr(F.col("coords"), F.col("q_coords")) <= F.col("r") + 1e-6)
    return _rounded(near.withColumn("dist", L2.expr(F.col("obj"), F.col("q_obj"))).where("dist <= r").select("query_id", "obj_id", "dist"))


_add("range_principal_components", _by_components, range_sql("vec64", RADIUS["vec64"]))

#: Radii (shares of the largest distance) and numbers of neighbours of the published grid: fixed values.
GRID_SHARES, GRID_K = (0.02, 0.04, 0.08, 0.16, 0.32), (5, 10, 20, 50, 100)


def _grid(s, d) -> DataFrame:
    """Mean distance computations a query of every method for each radius and each k of the grid; one run a method, all settings in it."""
    out = None
    for name in ("num2", "vec4", "words_fr"):
        m, objs, n = SETS[name][1], objects(s, d, name), len(GRID_K)
        top = scan.max_distance(objs, _every(s, d, name), m).first()[0] or 0.0
        pick = lambda values: F.element_at(F.array(*map(F.lit, values)), F.col("_i") + 1)
        asked = _every(s, d, name, rows=False).withColumn("_i", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
        q = asked.select((F.col("query_id") * n + F.col("_i")).alias("query_id"), "q_obj", pick([x * top for x in GRID_SHARES]).alias("r"), pick(GRID_K).alias("k"))
        ix = _index(s, d, name)
        parts = [(label, kind, raw) for label, rules in (("tree", search.ALL), ("tree_mtree_rules", search.MTREE)) for kind, raw in (("range", search.range_raw(ix, q, rules, with_distance=False)), ("knn", search.knn_raw(ix, q, rules)))]
        for f in FAMILIES:
            fam = _held(s, ("family", d, name, f), lambda f=f: Family(objs, m, f))
            parts += [(f, "range", fam.range_raw(q)), (f, "knn", fam.knn_raw(q))]
        for label, kind, raw in parts:
            i = F.pmod("query_id", F.lit(n)).cast("int") + 1
            setting = F.element_at(F.array(*[F.lit(float(x)) for x in (GRID_SHARES if kind == "range" else GRID_K)]), i)
            row = search.costs(raw).groupBy(setting.alias("setting")).agg(F.avg("n_dist").alias("n_dist"))
            row = row.select(F.lit(name).alias("data"), F.lit(kind).alias("kind"), "setting", F.lit(label).alias("method"), "n_dist")
            out = row if out is None else out.unionByName(row)
    return measures.compare(tree._kept(out), "tree", ["data", "kind", "setting"], "n_dist")


_add("cost_grid", _grid)


def _build_costs(s, d) -> DataFrame:
    """Seconds, distances and serialised bytes of each index beside the number of objects; the tree's bytes are those of its rows."""
    out = []
    for name in ("num2", "vec4", "bits48"):
        objs, m = objects(s, d, name), SETS[name][1]
        n, start = objs.count(), time.time()
        ix = tree.build_routed(objs, m, 2_000, seed=7) if _beyond(s, d, name) else tree.build_local(objs, m, seed=7)
        seconds, r = time.time() - start, tree.space_report(ix).first().asDict()
        out.append((name, "tree", n, seconds, int(ix.objects.agg(F.sum("n_centers")).first()[0] or 0), int(r["row_bytes"])))
        if _beyond(s, d, name):
            out += [(name, r["method"], n, r["seconds"], r["n_dist"], r["bytes"]) for r in built_by_parts(_dealt(s, d, name)[0], m).collect()]
        else:
            out += [(name, f, n, *Family(objs, m, f).built()) for f in FAMILIES]
    return s.createDataFrame(out, "data string, method string, n long, seconds double, n_dist long, bytes long")


_add("cost_build", _build_costs)


def _event_files(s, d, copies: int = 1) -> tuple[DataFrame, str]:
    """The events as a stream of files, each event so many times."""
    folder, e = f"{tree.shared_dir(s)}/stream-{random.getrandbits(64):x}", _events(s, d)
    for _ in range(copies):
        e.repartition(4).write.mode("append").parquet(f"{folder}/in")
    return streams.file_stream(s, f"{folder}/in", e.schema, 100), folder


def _stream_state(s, d) -> DataFrame:
    raw, folder = _event_files(s, d)
    return streams.run_once(streams.nearest_before(raw, 5, L2), folder).select(F.col("query_id").alias("event_id"), F.round("dist", 6).alias("dist"))


def _stream_first(s, d) -> DataFrame:
    raw, folder = _event_files(s, d, 2)
    return streams.run_once(streams.first_seen(raw, "query_id"), folder).agg(F.count("*").alias("events"), F.count_distinct("query_id").alias("ids"))


_add("stream_nearest_state", _stream_state, ORACLE["nearest_previous_event"])
_add("stream_first_seen", _stream_first, "SELECT count(*) AS events, count(DISTINCT event_id) AS ids FROM events")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["range_words_en"](spark, sf_dir)


