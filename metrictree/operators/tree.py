"""The separated ball tree: construction, layout, and views.

Objects are taken in a uniform random order (their priority). The first is the root center. A group (p, j) holds the objects
that center p captured at level j exactly; its centers are those members, in order, that no earlier one of them holds in
its ball of level j + 1, and every other member goes to the first that does, at the deepest level whose ball still holds it. So
an object's captures depend on objects of higher priority only, and the tree over the top of the order is the top of the whole
tree: it is built in one task, broadcast, and the others are routed through it without a shuffle; each then belongs to one
group, and groups are carved independently after one shuffle. The result is the same for any size of the top.
"""

from __future__ import annotations

import random
from dataclasses import dataclass, field
from functools import cached_property, reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.geometry import LEAF, LevelGeometry
from ..functions.metrics import HAMMING_BITS, Metric, metric as metric_by_name

TRACE = "array<struct<cp:bigint,prio:bigint,lvl:int,dist:double>>"
#: Objects of a tree that one task builds and that a search may hold in each worker.
LOCAL_OBJECTS = 500_000


#: Centers that members of a group meet at once, and members at a time that stay in a cache, where a metric's distances are taken many to many.
BLOCK, TILE = 64, 1_024


def _next(metric: Metric, size: int, before: int, after: int) -> int:
    """Centers of the next block: more while few members are captured, since a captured member needs no other center of its block."""
    if metric is not HAMMING_BITS:
        return 1
    return min(2 * size, BLOCK) if 16 * (before - after) <= before else max(size // 4, 1)


def _near(away: np.ndarray, center: np.ndarray, reach: float) -> np.ndarray | None:
    """(center, member): may the center hold the member, by their distances from the group's own? None: any may."""
    both = max(away.max(initial=-np.inf), center.max(initial=-np.inf)) - min(away.min(initial=np.inf), center.min(initial=np.inf))
    return None if both <= reach else np.abs(away - center[:, None]) <= reach


def _block(metric: Metric, store, head: np.ndarray, away: np.ndarray, radius: float, annulus: bool) -> np.ndarray:
    """Which of the first members of a group are centers: those that no earlier center among them holds."""
    mine = np.ones(len(head), bool)
    if len(head) > 1:
        near = _near(away, away, radius + metric.slack) if annulus else None
        for i in range(len(head)):
            if mine[i]:
                hold = metric.many(_stored(store, int(head[i])), store, head[i + 1 :]) <= radius
                mine[i + 1 :] &= ~(hold if near is None else hold & near[i, i + 1 :])
    return mine


def _first_hits(metric: Metric, of, centers: np.ndarray, center_away: np.ndarray, store, rows: np.ndarray, away: np.ndarray, radius: float, annulus: bool, place: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(place of the first center, in order, whose ball holds the member, or the number of centers; distance to it; centers met up to it) of each row.

    Members are told from centers by ``place``, where the centers lie among the rows: a center and what lies before it don't meet.
    """
    n, m, reach = len(rows), len(centers), radius + metric.slack
    by, dist, met = np.full(n, m), np.zeros(n), np.zeros(n, np.int64)
    if metric is not HAMMING_BITS:
        for i, c in enumerate(centers.tolist()):
            ok = by == m
            if annulus:
                ok &= np.abs(away - center_away[i]) <= reach
            if place is not None:
                ok[: place[i] + 1] = False
            at = np.flatnonzero(ok)
            if len(at):
                d = metric.many(_stored(of, c), store, rows[at])
                met[at] += 1
                hit = d <= radius
                by[at[hit]], dist[at[hit]] = i, d[hit]
        return by, dist, met
    code, most = of[centers][:, None], np.uint8(min(radius, 64.0))
    block = 0 if place is None else int(place[-1]) + 1
    own, gap, few = store[rows], np.empty((m, TILE), np.uint64), np.empty((m, TILE), np.uint8)  # made once: new ones of this size cost more than the distances
    for lo in [*([0] if block else ()), *range(block, n, TILE)]:
        part = slice(lo, block if lo < block else lo + TILE)
        here = own[part]
        d = np.bitwise_count(np.bitwise_xor(here, code, out=gap[:, : len(here)]), out=few[:, : len(here)])
        near = _near(away[part], center_away, reach) if annulus else None
        if lo < block:
            after = np.arange(lo, lo + d.shape[1]) > place[:, None]
            near = after if near is None else near & after
        hit = d <= most
        if near is not None:
            hit &= near
        first = by[part]
        if hit.any():
            i, x = np.divmod(np.flatnonzero(hit), hit.shape[1])
            first[x[::-1]] = i[::-1]
            taken = np.flatnonzero(first < m)
            dist[lo + taken] = d[first[taken], taken]
        met[part] = np.minimum(first + 1, m) if near is None else (near & (np.arange(m)[:, None] <= first)).sum(axis=0)
    return by, dist, met


def _captured(by: np.ndarray, none: int) -> list[tuple[int, np.ndarray]]:
    """(center, its rows, ascending) of every center that ``_first_hits`` found to hold any."""
    at = np.flatnonzero(by < none)
    at = at[np.argsort(by[at], kind="stable")]
    return [(int(by[x[0]]), x) for x in np.split(at, np.flatnonzero(np.diff(by[at])) + 1) if len(x)]


def _stored(store, row: int):
    return store[0][row, : store[1][row]] if isinstance(store, tuple) else store[row]


class Carver:
    """Carves groups of a packed store whose rows are in order of priority."""

    def __init__(self, metric: Metric, store, geometry: LevelGeometry, annulus: bool = True, page: int = 1, flat: int = 0):
        self.metric, self.store, self.geometry, self.annulus, self.page, self.flat = metric, store, geometry, annulus, page, flat
        self.compared = np.zeros(0 if store is None else len(store[1] if isinstance(store, tuple) else store), np.int64)
        self.captures: list[tuple[int, int, int, float]] = []  # row, center, level, distance
        self.start: dict[int, tuple[int, int, float]] = {}  # center: parent, level of its group, distance
        self.groups: dict[tuple[int, int], list[int]] = {}  # its centers in order
        self.records: dict[tuple[int, int], tuple[np.ndarray, np.ndarray]] = {}  # groups that stay whole: rows, distances, ascending
        self.distances = 0

    def query(self, row: int):
        return _stored(self.store, row)

    def far(self, c: int, rows: np.ndarray) -> np.ndarray:
        self.distances += len(rows)
        return self.metric.many(self.query(c), self.store, rows)

    def root(self, c: int, rows: np.ndarray) -> None:
        """Captures of the root center: level 1 at least."""
        d = self.far(c, rows) if len(rows) else np.zeros(0)
        self._capture(c, rows, d, np.maximum(self.geometry.level_of(d), 1))

    def _capture(self, c: int, rows: np.ndarray, d: np.ndarray, level: np.ndarray) -> None:
        for r, l, x in zip(rows.tolist(), level.tolist(), d.tolist(), strict=True):
            self.captures.append((r, c, l, x))
        for l in np.unique(level):
            self.open.append((c, int(l), rows[level == l], d[level == l]))

    def run(self, opened: list[tuple[int, int, np.ndarray, np.ndarray]] | None = None) -> None:
        if opened is not None:
            self.open = opened
        while self.open:
            p, j, rows, dp = self.open.pop()
            if self.page > 1 and len(rows) <= self.page or self.flat and self._useless(j, rows):
                order = np.lexsort((rows, dp))
                self.records[p, j] = rows[order], dp[order]
                continue
            centers = self.groups.setdefault((p, j), [])
            radius, size = float(self.geometry.w(j + 1)), 1
            while len(rows):
                head, dh = rows[:size], dp[:size]
                mine = _block(self.metric, self.store, head, dh, radius, self.annulus)
                for c, dc in zip(head[mine].tolist(), dh[mine].tolist(), strict=True):
                    centers.append(c)
                    self.start[c] = (p, j, dc)
                # those of the block that are no centers met the centers before them, and the others all of them
                own = np.flatnonzero(mine)
                by, d, met = _first_hits(self.metric, self.store, head[mine], dh[mine], self.store, rows, dp, radius, self.annulus, np.concatenate([own, np.full(len(rows), len(rows))])[: len(own)])
                self.compared[rows] += met
                self.distances += int(met.sum())
                for i, taken in _captured(by, len(own)):
                    self._capture(int(head[own[i]]), rows[taken], d[taken], np.maximum(self.geometry.level_of(d[taken]), j + 1))
                left = by == len(own)
                left[own] = False
                size = _next(self.metric, size, len(rows) - len(own), int(left.sum()))
                rows, dp = rows[left], dp[left]

    open: list = []

    def _useless(self, j: int, rows: np.ndarray) -> bool:
        """Would carving capture next to nothing? Judged on the first 2 * flat members alone."""
        if len(rows) < 2 * self.flat:
            return False
        radius, centers = float(self.geometry.w(j + 1)), rows[: self.flat]
        left = rows[self.flat : 2 * self.flat]
        hit = np.zeros(len(left), bool)
        for c in centers:
            hit |= self.far(int(c), left) <= radius
        return hit.mean() < 0.05

    def leaf_order(self, root: int) -> list[int]:
        """Rows as leaves: a center first, then its groups from the deepest level up, siblings in order."""
        levels: dict[int, list[int]] = {}
        for p, j in [*self.groups, *self.records]:
            levels.setdefault(p, []).append(j)
        out, todo = [], [("c", root, 0)]
        while todo:
            kind, c, j = todo.pop()
            if kind == "r":
                out.extend(self.records[c, j][0].tolist())
                continue
            out.append(c)
            for l in sorted(levels.get(c, ())):  # pushed shallow first, so the deepest is popped first
                if (c, l) in self.records:
                    todo.append(("r", c, l))
                else:
                    todo.extend(("c", u, 0) for u in reversed(self.groups[c, l]))
        return out


@dataclass
class TreeIndex:
    """objects: ``obj_id, obj, prio, members, parent_cp, start_lev, dis2cp, n_centers, trace, leaf_pos, page_leaf``."""

    objects: DataFrame
    geometry: LevelGeometry
    metric: Metric
    root_id: int
    stats: dict = field(default_factory=dict)

    @cached_property
    def centers(self) -> DataFrame:
        """A row for each center: ``cp_id, cp_obj, dis2cp, l, levs, rs, start_lev, parent_cp``; levels from shallow to the leaf."""
        return center_rows(self.objects)

    def nodes(self) -> DataFrame:
        return node_view(self)

    def save(self, path: str) -> None:
        """Sorted by leaf, so that leaf intervals and distances prune row groups."""
        self.objects.repartitionByRange("leaf_pos").sortWithinPartitions("leaf_pos").write.mode("overwrite").parquet(f"{path}/objects")
        spark = self.objects.sparkSession
        spark.createDataFrame([(self.geometry.beta, self.geometry.diameter, self.metric.name, self.root_id)], "beta double, diameter double, metric string, root_id long").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")


def load_index(spark: SparkSession, path: str) -> TreeIndex:
    m = spark.read.parquet(f"{path}/meta").first()
    return TreeIndex(spark.read.parquet(f"{path}/objects"), LevelGeometry(m["beta"], m["diameter"]), metric_by_name(m["metric"]), m["root_id"])


def root_scan(objs: DataFrame, metric: Metric) -> tuple[int, object, float]:
    """Root center and the greatest distance from it, or what the metric says no distance exceeds: two aggregates."""
    root = objs.orderBy("prio", "obj_id").select("obj_id", "obj").first()
    if root is None:
        return -1, None, 0.0
    if metric.most is not None:
        return root["obj_id"], root["obj"], metric.most
    as_lit = F.lit(root["obj"]) if not isinstance(root["obj"], list) else F.array(*map(F.lit, root["obj"]))
    far = objs.select(metric.expr(F.col("obj"), as_lit).alias("d")).agg(F.max("d")).first()[0]
    return root["obj_id"], root["obj"], float(far or 0.0)


def draw_beta(seed: int) -> float:
    return random.Random(seed).uniform(0.5, 1.0)


_CARVED = f"obj_id long, parent_cp long, start_lev int, dis2cp double, n_centers int, trace {TRACE}, leaf_pos long, page_leaf boolean"


def _rows_of(carver: Carver, ids: np.ndarray, prio: np.ndarray, root: int | None, members: list[int]) -> pd.DataFrame:
    traces: dict[int, list] = {}
    for r, c, l, d in carver.captures:
        traces.setdefault(r, []).append((int(ids[c]), int(prio[c]), l, d))
    order = carver.leaf_order(root) if root is not None else []
    leaf = {r: i for i, r in enumerate(order)}
    held = {int(r): (p, j, float(d)) for (p, j), (rows, ds) in carver.records.items() for r, d in zip(rows, ds, strict=True)}
    out = []
    for r in members:
        p, j, d = carver.start.get(r) or held.get(r) or (None, 0, 0.0)
        trace = sorted(traces.get(r, []), key=lambda t: t[2])
        out.append((int(ids[r]), None if p is None else int(ids[p]), j, d, int(carver.compared[r]) + len([t for t in trace[:1] if root is not None]), [dict(zip(("cp", "prio", "lvl", "dist"), t, strict=True)) for t in trace], leaf.get(r), r in held))
    return _carved_frame(out)


def _carved_frame(rows: list[tuple]) -> pd.DataFrame:
    """Ids stay 64-bit integers beside nulls."""
    out = pd.DataFrame(rows, columns=["obj_id", "parent_cp", "start_lev", "dis2cp", "n_centers", "trace", "leaf_pos", "page_leaf"], dtype=object)
    return out.astype({"obj_id": "int64", "parent_cp": "Int64", "start_lev": "int32", "dis2cp": "float64", "n_centers": "int32", "leaf_pos": "Int64", "page_leaf": "bool"})


def build_local(objs: DataFrame, metric: Metric, beta: float | None = None, seed: int = 0, annulus: bool = True, page: int = 1, flat: int = 0) -> TreeIndex:
    """The whole tree in one task on an executor; more than LOCAL_OBJECTS are refused. page: groups of so many objects stay whole."""
    if (n := objs.count()) > LOCAL_OBJECTS:
        raise ValueError(f"{n} objects: more than {LOCAL_OBJECTS} go through build_routed or rings")
    root_id, _, diameter = root_scan(objs, metric)
    geometry = LevelGeometry(draw_beta(seed) if beta is None else beta, diameter)

    def carve(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["prio", "obj_id"], ignore_index=True)
        carver = Carver(metric, metric.pack(pdf["obj"].tolist()), geometry, annulus, page, flat)
        carver.open = []
        carver.root(0, np.arange(1, len(pdf)))
        carver.run()
        return _rows_of(carver, pdf["obj_id"].to_numpy(), pdf["prio"].to_numpy(), 0, list(range(len(pdf))))

    carved = objs.select("obj_id", "obj", "prio", F.lit(0).alias("_one")).groupBy("_one").applyInPandas(carve, _CARVED)
    out = objs.join(carved.withColumnRenamed("obj_id", "_o"), F.col("obj_id") == F.col("_o")).drop("_o")
    return TreeIndex(_kept(out), geometry, metric, root_id)


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names; a local session without one gets a folder of its own, a cluster without one is refused."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None)
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        if not named and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors see")
        sc.setCheckpointDir(named or "/tmp/metrictree-checkpoints")
    return named or sc._jsc.sc().getCheckpointDir().get()


def _kept(df: DataFrame) -> DataFrame:
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


@dataclass
class _Centers:
    """Centers that objects are routed through: ids, priorities, distances from the parent, packed objects, and their rows, in order, for each (parent's id, level)."""

    ids: np.ndarray
    prio: np.ndarray
    away: np.ndarray
    store: object
    groups: dict[tuple[int, int], np.ndarray]


def _centers_of(rows: pd.DataFrame, metric: Metric) -> _Centers:
    """Of rows ``obj_id, obj, prio, parent_cp, start_lev, dis2cp``."""
    rows = rows.sort_values(["prio", "obj_id"], ignore_index=True)
    groups = {(int(p), int(j)): np.sort(at) for (p, j), at in rows.groupby(["parent_cp", "start_lev"]).indices.items()}
    return _Centers(rows["obj_id"].to_numpy(), rows["prio"].to_numpy(), rows["dis2cp"].to_numpy(float), metric.pack(rows["obj"].tolist()) if len(rows) else None, groups)


def _route_on(tops: _Centers, metric: Metric, geometry: LevelGeometry, annulus: bool, b: pd.DataFrame) -> pd.DataFrame:
    """Objects with ``parent_cp, start_lev, dis2cp, n_centers, trace`` go on to the last center that captures them: a group's members meet one center at a time, all at once."""
    store, parent, level = metric.pack(b["obj"].tolist()), b["parent_cp"].to_numpy(np.int64).copy(), b["start_lev"].to_numpy(np.int64).copy()
    away, compared, trace = b["dis2cp"].to_numpy(float).copy(), b["n_centers"].to_numpy(np.int64).copy(), [list(t) for t in b["trace"]]
    todo = [(int(p), int(j), np.sort(at)) for (p, j), at in pd.DataFrame({"p": parent, "j": level}).groupby(["p", "j"]).indices.items()]
    while todo:
        p, j, left = todo.pop()
        centers, radius, at, size = tops.groups.get((p, j), np.zeros(0, np.int64)), float(geometry.w(j + 1)), 0, 1
        while len(left) and at < len(centers):
            part = centers[at : at + size]
            by, d, met = _first_hits(metric, tops.store, part, tops.away[part], store, left, away[left], radius, annulus)
            compared[left] += met
            for i, taken in _captured(by, len(part)):
                mine, x, c = left[taken], d[taken], part[i]
                own, deep = int(tops.ids[c]), np.maximum(geometry.level_of(x), j + 1)
                parent[mine], level[mine], away[mine] = own, deep, x
                for r, l, y in zip(mine.tolist(), deep.tolist(), x.tolist(), strict=True):
                    trace[r].append({"cp": own, "prio": int(tops.prio[c]), "lvl": l, "dist": y})
                todo += [(own, l, mine[deep == l]) for l in set(deep.tolist())]
            at, rest = at + len(part), left[by == len(part)]
            size, left = _next(metric, size, len(left), len(rest)), rest
    return b.assign(parent_cp=parent, start_lev=level, dis2cp=away, n_centers=compared, trace=trace)


#: Objects that are routed at once; groups of more objects are carved alone.
ROUTED, SMALL = 100_000, 5_000


def build_routed(objs: DataFrame, metric: Metric, sample_size: int, beta: float | None = None, seed: int = 0, annulus: bool = True, max_group: int = 100_000, batch: int = 25_000, rounds: int = 12) -> TreeIndex:
    """The same tree: top on the ``sample_size`` first objects, the others routed by broadcast, groups carved after one shuffle.

    Of a group of more than ``max_group`` objects, about ``batch`` first members are carved alone, and the others are routed on through them,
    at most ``rounds`` times. What a group's members have met, they don't meet again. A group's first members stay the first of it, so nothing changes in the tree.
    """
    spark = objs.sparkSession
    root_id, root_obj, diameter = root_scan(objs, metric)
    geometry = LevelGeometry(draw_beta(seed) if beta is None else beta, diameter)
    top = objs.orderBy("prio", "obj_id").select("obj_id", "obj", "prio").limit(sample_size).toPandas()  # bounded by the parameter
    obj_type = objs.schema["obj"].dataType.simpleString()
    routed_schema = f"obj_id long, obj {obj_type}, prio long, parent_cp long, start_lev int, dis2cp double, n_centers int, trace {TRACE}"

    def carve_top(batches):
        t = pd.concat(list(batches)).sort_values(["prio", "obj_id"], ignore_index=True)
        carver = Carver(metric, metric.pack(t["obj"].tolist()), geometry, annulus)
        carver.open = []
        carver.root(0, np.arange(1, len(t)))
        carver.run()
        rows = _rows_of(carver, t["obj_id"].to_numpy(), t["prio"].to_numpy(), None, list(range(len(t))))
        rows["n_centers"] += (rows["trace"].str.len() > 0).astype(int)
        yield rows

    def route_by(centers: pd.DataFrame):
        sent = spark.sparkContext.broadcast(_centers_of(centers, metric))

        def route(batches):
            held, n = [], 0
            for b in batches:
                held.append(b)
                n += len(b)
                if n >= ROUTED:
                    yield _route_on(sent.value, metric, geometry, annulus, pd.concat(held, ignore_index=True))
                    held, n = [], 0
            if n:
                yield _route_on(sent.value, metric, geometry, annulus, pd.concat(held, ignore_index=True))

        return route

    def from_root(batches):
        for b in batches:
            if len(b):
                d = metric.many(metric.one(root_obj), metric.pack(b["obj"].tolist()), np.arange(len(b))).astype(float)
                level = np.maximum(geometry.level_of(d), 1)
                prio = int(top["prio"].iloc[0])
                yield b.assign(parent_cp=root_id, start_lev=level, dis2cp=d, n_centers=1, trace=[[{"cp": root_id, "prio": prio, "lvl": l, "dist": x}] for l, x in zip(level.tolist(), d.tolist(), strict=True)])

    def carve(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["prio", "obj_id"], ignore_index=True)
        carver, away = Carver(metric, metric.pack(pdf["obj"].tolist()), geometry, annulus), pdf["dis2cp"].to_numpy()
        groups = pdf.groupby(["parent_cp", "start_lev"]).indices.items()
        carver.run([(-1 - i, int(j), np.sort(at), away[np.sort(at)]) for i, ((_, j), at) in enumerate(groups)])
        ids, prio, parent, before, known_trace = (pdf[x].to_numpy() for x in ("obj_id", "prio", "parent_cp", "n_centers", "trace"))
        traces: dict[int, list] = {}
        for r, c, l, d in carver.captures:
            traces.setdefault(r, []).append({"cp": int(ids[c]), "prio": int(prio[c]), "lvl": l, "dist": d})
        out = []
        for r in range(len(pdf)):
            p, j, d = carver.start[r]
            trace = [dict(t) for t in known_trace[r]] + sorted(traces.get(r, []), key=lambda t: t["lvl"])
            out.append((int(ids[r]), int(parent[r]) if p < 0 else int(ids[p]), j, d, int(before[r] + carver.compared[r]), trace, None, False))
        return _carved_frame(out)

    def without(rows: DataFrame, ids: DataFrame) -> DataFrame:
        return rows.join(F.broadcast(ids.select(F.col("obj_id").alias("_t"))), F.col("obj_id") == F.col("_t"), "left_anti")

    def carved(rows: DataFrame) -> DataFrame:
        """Groups are whole in a task: large ones by themselves, the others, most of them of few objects, many at once."""
        size = rows.groupBy("parent_cp", "start_lev").agg(F.count("*").alias("n")).where(F.col("n") > SMALL).select(F.col("parent_cp").alias("_p"), F.col("start_lev").alias("_j"))
        alone, key = F.col("_p").isNotNull(), F.xxhash64("parent_cp", "start_lev")
        marked = rows.join(F.broadcast(size), (F.col("parent_cp") == F.col("_p")) & (F.col("start_lev") == F.col("_j")), "left")
        marked = marked.withColumn("_k", F.when(alone, key).otherwise(F.pmod(key, F.lit(1 + rows.count() // SMALL)))).drop("_p", "_j")
        return marked.repartition(8 * spark.sparkContext.defaultParallelism, "_k").groupBy("_k").applyInPandas(carve, _CARVED)

    spread = lambda rows: rows.repartition(spark.sparkContext.defaultParallelism, "obj_id")
    known = spark.createDataFrame(top[["obj_id"]].astype("int64"), "obj_id long")
    first = objs.select("obj_id", "obj", "prio").join(F.broadcast(known.withColumnRenamed("obj_id", "_t")), F.col("obj_id") == F.col("_t"), "left_semi")
    done = [_kept(first.coalesce(1).mapInPandas(carve_top, _CARVED))] if len(top) else [spark.createDataFrame([], _CARVED)]
    placed = ["obj_id", "parent_cp", "start_lev", "dis2cp"]
    centers = top.merge(done[0].select(*placed).where("parent_cp is not null").toPandas(), on="obj_id")
    routed = spread(without(objs.select("obj_id", "obj", "prio"), known)).mapInPandas(from_root, routed_schema)
    for turn in range(rounds + 1):
        routed = _kept(routed.mapInPandas(route_by(centers), routed_schema))
        sizes = routed.groupBy("parent_cp", "start_lev").agg(F.count("*").alias("n")).where(F.col("n") > max_group)
        if turn == rounds or sizes.isEmpty():
            break
        # a threshold on priorities takes about a batch of the first members of each heavy group
        heavy = routed.join(F.broadcast(sizes.select(F.col("parent_cp").alias("_p"), F.col("start_lev").alias("_j"), "n")), (F.col("parent_cp") == F.col("_p")) & (F.col("start_lev") == F.col("_j")))
        sample = heavy.where(F.pmod(F.xxhash64(F.lit(turn), "obj_id"), F.col("n")) < 20 * batch).groupBy("_p", "_j", "n").agg(F.sort_array(F.collect_list("prio")).alias("a"))
        last = F.greatest(F.lit(1), F.floor(F.size("a") * F.lit(float(batch)) / F.col("n"))).cast("int") - 1
        bounds = sample.select(F.col("_p").alias("_p2"), F.col("_j").alias("_j2"), F.get("a", last).alias("most"))
        members = _kept(heavy.join(F.broadcast(bounds), (F.col("_p") == F.col("_p2")) & (F.col("_j") == F.col("_j2"))).where(F.col("prio") <= F.col("most")).select(*routed.columns))
        done.append(_kept(carved(members)))
        centers = members.select("obj_id", "obj", "prio").join(done[-1].select(*placed), "obj_id").toPandas()
        routed = spread(without(routed, members))
    every = reduce(DataFrame.unionByName, [*done, carved(routed)]).drop("leaf_pos")
    out = objs.join(every.withColumnRenamed("obj_id", "_o"), F.col("obj_id") == F.col("_o")).drop("_o")
    return TreeIndex(rank_leaves(_kept(out)), geometry, metric, root_id)


def leaf_key(trace: str = "trace"):
    """Array whose lexicographic order is the order of leaves."""
    steps = F.flatten(F.transform(trace, lambda t: F.array(t["prio"], -t["lvl"].cast("bigint"))))
    return F.concat(steps, F.array(F.col("prio"), F.lit(-LEAF).cast("bigint")))


def rank_leaves(objects: DataFrame) -> DataFrame:
    """leaf_pos by a range-partitioned sort; only the partitions' sizes meet in one place."""
    ordered = objects.withColumn("_key", leaf_key()).repartitionByRange("_key").sortWithinPartitions("_key")
    ordered = _kept(ordered.withColumn("_part", F.spark_partition_id()).withColumn("_in", F.monotonically_increasing_id()))
    sizes = ordered.groupBy("_part").agg(F.count("*").alias("n"), F.min("_in").alias("_low"))
    earlier = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    base = sizes.select(F.col("_part").alias("_p"), "_low", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("base"))
    return ordered.join(F.broadcast(base), F.col("_part") == F.col("_p")).withColumn("leaf_pos", F.col("base") + F.col("_in") - F.col("_low")).drop("_key", "_part", "_in", "_p", "_low", "base")


def center_rows(objects: DataFrame) -> DataFrame:
    captured = objects.select(F.explode("trace").alias("t")).select("t.cp", "t.lvl").groupBy("cp", "lvl").agg(F.count("*").alias("n"))
    listed = captured.groupBy("cp").agg(F.sort_array(F.collect_list(F.struct("lvl", "n"))).alias("a"))
    c = objects.where(~F.col("page_leaf")).join(listed, F.col("obj_id") == F.col("cp"), "left")
    a = F.coalesce("a", F.array().cast("array<struct<lvl:int,n:bigint>>"))
    c = c.withColumn("a", a)
    # a node holds what was captured at its level or deeper
    rs = F.transform(F.sequence(F.lit(1), F.size("a") + 1), lambda i: F.col("leaf_pos") + 1 + F.aggregate(F.filter("a", lambda x, k: k >= i - 1), F.lit(0).cast("bigint"), lambda s, x: s + x["n"]))
    levs = F.concat(F.transform("a", lambda x: x["lvl"]), F.array(F.lit(LEAF)))
    return c.select(F.col("obj_id").alias("cp_id"), F.col("obj").alias("cp_obj"), "dis2cp", F.col("leaf_pos").alias("l"), levs.alias("levs"), rs.alias("rs"), "start_lev", "parent_cp")


def node_view(index: TreeIndex) -> DataFrame:
    """Pointer form: ``cp_id, lev, l, r, dis2cp, parent_cp, parent_lev``. A center's nodes form a chain; the first hangs below its group's node."""
    c = index.centers.select("cp_id", "l", "dis2cp", "parent_cp", "start_lev", "levs", F.posexplode(F.arrays_zip("levs", "rs")).alias("i", "x"))
    first = F.col("i") == 0
    parent_lev = F.when(first, F.col("start_lev")).otherwise(F.col("levs")[F.greatest(F.col("i") - 1, F.lit(0))])
    own = F.col("cp_id") == index.root_id
    return c.select("cp_id", F.col("x.levs").alias("lev"), "l", F.col("x.rs").alias("r"), F.when(first, F.col("dis2cp")).otherwise(F.lit(0.0)).alias("dis2cp"), F.when(first, F.col("parent_cp")).otherwise(F.col("cp_id")).alias("parent_cp"), F.when(first & own, F.lit(0)).otherwise(parent_lev).alias("parent_lev"))


def space_report(index: TreeIndex) -> DataFrame:
    """Bytes of the pointer form (40 a node, 4 an edge) and of the row form (12 an object, 16 a node), and the saving."""
    t = index.centers.agg(F.count("*").alias("n"), F.sum(F.size("levs")).cast("long").alias("nodes"))
    pointer, rows = 40 * F.col("nodes") + 4 * (F.col("nodes") - 1), 12 * F.col("n") + 16 * F.col("nodes")
    return t.select(F.col("n").alias("objects"), "nodes", pointer.alias("pointer_bytes"), rows.alias("row_bytes"), (1 - rows / pointer).alias("saving"))


def child_edges(index: TreeIndex) -> DataFrame:
    """``cp_id, lev, child_cp, child_lev, dis2cp``: every node's children, the same center's next ball first."""
    n = index.nodes()
    return n.where("parent_lev > 0").select(F.col("parent_cp").alias("cp_id"), F.col("parent_lev").alias("lev"), F.col("cp_id").alias("child_cp"), F.col("lev").alias("child_lev"), "dis2cp", "l", "r")
