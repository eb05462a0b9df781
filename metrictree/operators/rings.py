"""Search on sets of any size: a broadcast top, and rings of the other objects around its centers.

The top of the tree (a uniform sample of a size given as a parameter, carved once and broadcast) routes every object, without a shuffle,
to the last center that captures it. Its bucket (center, level) is a ring: all members lie between two radii of the center, and none within
the next radius of the top's centers in that group. Buckets are packed into shelves, large ones over several. Queries descend the top by the
same bounds and go, once each, to the shelves of the buckets that are left; there each is compared with the members whose stored distance fits.
A shelf shrinks as queries grow in number, so that a task's work and answers are bounded. Nothing that grows with the data is broadcast or
collected. A null query object and an empty set give no answers.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import LevelGeometry
from ..functions.metrics import Metric, text_bits
from .tree import Carver, draw_beta, root_scan, _kept


@dataclass
class Top:
    """The carved sample, made once on the driver: packed objects in order of priority, and the centers of each (center, level)."""

    ids: np.ndarray
    objs: list
    store: object
    groups: dict[tuple[int, int], np.ndarray]
    geometry: LevelGeometry
    metric: Metric

    def __post_init__(self):
        self.levels: dict[int, list[int]] = {}
        for p, j in self.groups:
            self.levels.setdefault(p, []).append(j)

    def level(self, d: np.ndarray, least: int) -> np.ndarray:
        return np.maximum(self.geometry.level_of(d), least)


@dataclass
class RingIndex:
    """objects: ``bucket, away, obj_id, obj``, all objects; top: the sample with its carving."""

    objects: DataFrame
    top: Top
    sent: Broadcast
    metric: Metric
    bounds: DataFrame  # a row for each bucket: cp, lvl, bucket, lo, hi, n, and weight, its objects as so many plain ones

    def save(self, path: str) -> None:
        """Partition folders by bucket hash, sorted by distance inside: queries prune files and row groups."""
        self.objects.withColumn("part", F.pmod(F.xxhash64("bucket"), F.lit(256))).repartition("part").sortWithinPartitions("bucket", "away").write.mode("overwrite").partitionBy("part").parquet(path)


def _carved(top: pd.DataFrame, metric: Metric, geometry: LevelGeometry) -> Top:
    carver = Carver(metric, metric.pack(top["obj"].tolist()) if len(top) else None, geometry)
    carver.open = []
    if len(top):
        carver.root(0, np.arange(1, len(top)))
        carver.run()
    return Top(top["obj_id"].to_numpy(), top["obj"].tolist(), carver.store, {k: np.array(v, np.int64) for k, v in carver.groups.items()}, geometry, metric)


def _route(top: Top, objs: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(center, level, distance to it) of each object: members of a group are compared with one center at a time, all at once."""
    n, metric = len(objs), top.metric
    store = metric.pack(objs)
    cp, away = np.zeros(n, np.int64), metric.many(metric.one(top.objs[0]), store, np.arange(n)).astype(float)
    lvl = top.level(away, 1)
    work = [(0, np.arange(n))]
    while work:
        p, rows = work.pop()
        level = lvl[rows]  # a copy: captured members get other levels meanwhile
        for j in np.unique(level).tolist():
            centers, left = top.groups.get((p, j), ()), rows[level == j]
            inner = float(top.geometry.w(j + 1))
            few = len(left) < len(centers)  # then each member meets all centers at once
            for c in () if few else centers:
                if not len(left):
                    break
                d = metric.many(metric.one(top.objs[c]), store, left)
                hit = d <= inner
                if hit.any():
                    mine = left[hit]
                    cp[mine], away[mine], lvl[mine] = c, d[hit], top.level(d[hit], j + 1)
                    work.append((int(c), mine))
                    left = left[~hit]
            for x in left.tolist() if few else ():
                d = metric.many(metric.one(objs[x]), top.store, centers)
                hit = np.flatnonzero(d <= inner)
                if len(hit):
                    first = d[hit[:1]]
                    cp[x], away[x], lvl[x] = centers[hit[0]], first[0], top.level(first, j + 1)[0]
                    work.append((int(cp[x]), np.array([x])))
    return cp, lvl, away


def _descend(top: Top, q, r: float) -> tuple[dict[int, float], dict[int, list[int]]]:
    """Centers of the top that no bound excludes, with their distances, and their levels whose buckets hold no answer."""
    w, many = top.geometry.w, top.metric.many
    seen, shut, open_ = {0: float(many(q, top.store, np.zeros(1, np.int64))[0])}, {}, [0]
    while open_:
        p = open_.pop()
        d = seen[p]
        for j in top.levels.get(p, ()):
            inner = float(w(j + 1))
            # members lie between two radii of p; those of the root's first level may lie farther
            if d + r < inner or d - r > float(w(j)) and (p or j > 1):
                continue
            centers = top.groups[p, j]
            x = many(q, top.store, centers)
            least = np.minimum.accumulate(x)
            if inner - least[-1] > r:
                shut.setdefault(p, []).append(j)
            before = np.concatenate([[np.inf], least[:-1]])
            for i in np.flatnonzero((x - r <= inner) & (inner - before <= r)).tolist():
                seen[int(centers[i])] = float(x[i])
                open_.append(int(centers[i]))
    return seen, shut


def build_rings(objs: DataFrame, metric: Metric, sample_size: int, beta: float | None = None, seed: int = 0) -> RingIndex:
    root_id, _, diameter = root_scan(objs, metric)
    geometry = LevelGeometry(draw_beta(seed) if beta is None else beta, diameter)
    top = _carved(objs.orderBy("prio", "obj_id").select("obj_id", "obj").limit(sample_size).toPandas(), metric, geometry)  # bounded by the parameter
    sent = objs.sparkSession.sparkContext.broadcast(top)
    routed = _routed(sent, objs)
    return RingIndex(routed, top, sent, metric, _kept(_bounds(routed, metric)))


def append_objects(index: RingIndex, more: DataFrame) -> RingIndex:
    """The index with more rows of ``obj_id, obj``, routed by the top that is there; nothing that is indexed moves.

    Answers stay exact however many rows come, also rows that lie beyond the root's first radius: buckets carry their own bounds. Rows are taken
    as they are, repeated values and ids too. A top that has become small against the set costs time, not answers. Null objects are left out; an
    empty index has no top to route by and is refused.
    """
    if not len(index.top.ids):
        raise ValueError("nothing is indexed: build the index from the rows")
    routed = _routed(index.sent, more.where("obj is not null"))
    both = index.bounds.unionByName(_bounds(routed, index.metric)).groupBy("bucket", "cp", "lvl").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("n").alias("n"), F.sum("weight").alias("weight"))
    return RingIndex(index.objects.unionByName(routed), index.top, index.sent, index.metric, _kept(both))


def _bounds(routed: DataFrame, metric: Metric) -> DataFrame:
    weight = F.ceil(F.octet_length("obj") / metric.unit) if metric.unit else F.lit(1).cast("long")
    return routed.groupBy("bucket", "cp", "lvl").agg(F.min("away").alias("lo"), F.max("away").alias("hi"), F.count("*").alias("n"), F.sum(weight).alias("weight"))


def _pieces(objs: list, metric: Metric) -> list[slice]:
    """Objects in a row whose packed store stays in bounds."""
    if not metric.unit:
        return [slice(0, len(objs))]
    piece = np.cumsum([len(x) / metric.unit for x in objs]) // PIECE
    cuts = [0, *(np.flatnonzero(np.diff(piece)) + 1).tolist(), len(objs)]
    return [slice(a, b) for a, b in zip(cuts, cuts[1:], strict=False) if a < b]


def _routed(sent: Broadcast, objs: DataFrame) -> DataFrame:
    obj_type = objs.schema["obj"].dataType.simpleString()

    def route(batches):
        top = sent.value
        own = {int(o): r for r, o in enumerate(top.ids)}
        for b in batches:
            if not len(b):
                continue
            objs = b["obj"].tolist()
            cp, lvl, away = (np.concatenate(x) for x in zip(*(_route(top, objs[p]) for p in _pieces(objs, top.metric)), strict=True))
            for x, o in enumerate(b["obj_id"].tolist()):
                if own.get(o) == cp[x] and away[x] <= top.metric.slack:  # a sampled object is its own center; another one of its id isn't
                    cp[x], lvl[x], away[x] = own[o], 0, 0.0
            yield b.assign(cp=cp, lvl=lvl, away=away)

    routed = objs.select("obj_id", "obj").mapInPandas(route, f"obj_id long, obj {obj_type}, cp int, lvl int, away double")
    return _kept(routed.withColumn("bucket", F.col("cp").cast("long") * 4096 + F.col("lvl")))


#: Objects of a shelf, at least and at most, and the pairs of a query and an object that meet on one.
SHELF, SHELF_PAIRS = (1_000, 200_000), 2_000_000_000
#: Objects that are routed at once, where the metric counts them by their bytes.
PIECE = 100_000
#: Larger sets take a second radius of nearest-neighbour search from one in so many objects, so many shelves at a time.
SECOND_SAMPLE, SAMPLED, FOLD = 100_000, 16, 4


def _shelves(index: RingIndex, asked: int) -> pd.DataFrame:
    """The buckets (their number is bounded by the top) with ``shelf``, their first shelf, and ``parts``, over how many they go."""
    b = index.bounds.toPandas().sort_values(["cp", "lvl"], ignore_index=True)
    n, tasks = int(b["weight"].sum()), index.objects.sparkSession.sparkContext.defaultParallelism
    size = int(np.clip(min(n // (4 * tasks), SHELF_PAIRS // max(asked, 1)), *SHELF))
    b["parts"], shelf, filled, out = -(-b["weight"] // size), -1, size, []
    for m, parts in zip(b["weight"].tolist(), b["parts"].tolist(), strict=True):
        if parts > 1:
            out.append(shelf + 1)
            shelf, filled = shelf + parts, size
        else:
            if filled + m > size:
                shelf, filled = shelf + 1, 0
            out.append(shelf)
            filled += m
    b["shelf"] = np.array(out, np.int64)
    return b


def _asked(index: RingIndex, queries: DataFrame, shelves: pd.DataFrame, fold: int) -> DataFrame:
    """The queries (``query_id, q_obj, r`` and maybe ``k``), once for each shelf that a descent of the top doesn't rule out."""
    held = {k: shelves[k].to_numpy() for k in ("cp", "lvl", "lo", "hi", "shelf", "parts")}
    sent = index.objects.sparkSession.sparkContext.broadcast(held)
    top_sent = index.sent

    def pick(batches):
        top, b = top_sent.value, sent.value
        cp, first, parts = b["cp"].astype(np.int64), b["shelf"], b["parts"]
        for q in batches:
            at, to = [], []
            for i, (obj, r) in enumerate(zip(q["q_obj"], q["r"], strict=True)):
                if obj is None or not r >= 0 or not len(top.ids):
                    continue
                reach = float(r) + top.metric.slack
                seen, shut = _descend(top, top.metric.one(obj), reach)
                d = np.full(len(top.ids), np.inf)
                d[list(seen)] = list(seen.values())
                d = d[cp]
                alive = np.isfinite(d) & (d - reach <= b["hi"]) & (d + reach >= b["lo"])
                for p, levels in shut.items():
                    alive &= ~((cp == p) & np.isin(b["lvl"], levels))
                alive = np.flatnonzero(alive)
                mine = np.unique(np.concatenate([np.zeros(0, np.int64), *(np.arange(first[x], first[x] + parts[x]) for x in alive)]) // fold)
                at += [i] * len(mine)
                to += mine.tolist()
            yield q.iloc[at].assign(shelf=np.array(to, np.int64))

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in queries.schema.fields)
    return queries.mapInPandas(pick, fields + ", shelf long")


def _list_of(column: pa.ChunkedArray) -> list:
    """Values of a column; vectors as numpy rows where they are whole and of one length."""
    c = column.combine_chunks()
    if pa.types.is_list(c.type) and pa.types.is_floating(c.type.value_type) and len(c) and not c.null_count:
        flat, ends = c.flatten(), np.diff(c.offsets.to_numpy())
        if not flat.null_count and (ends == ends[0]).all():
            return list(flat.to_numpy(zero_copy_only=False).reshape(len(c), -1))
    return c.to_pylist()


def _met(index: RingIndex, queries: DataFrame, objects: DataFrame | None = None) -> DataFrame:
    """``query_id, obj_id, dist`` within r of each query; of a query with ``k``, the k nearest of each shelf at most."""
    shelves, nearest, sent, fold = _shelves(index, queries.count()), "k" in queries.columns, index.sent, 1 if objects is None else FOLD
    placed = index.objects.sparkSession.createDataFrame(shelves[["bucket", "shelf", "parts"]].rename(columns={"bucket": "_bucket", "shelf": "_first"}), "_bucket long, _first long, parts long")
    o = (index.objects if objects is None else objects).join(F.broadcast(placed), F.col("bucket") == F.col("_bucket"))
    o = o.select(F.expr(f"(_first + pmod(xxhash64(obj_id), parts)) div {fold}").alias("shelf"), "cp", "bucket", "away", "obj_id", "obj")

    def meet(left: pa.Table, right: pa.Table) -> pa.Table:
        top = sent.value
        metric, slack = top.metric, top.metric.slack
        found_q, found_o, found_d = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
        if len(left) and len(right):
            away, bucket = left["away"].to_numpy(), left["bucket"].to_numpy()
            order = np.lexsort((away, bucket))
            left, away, bucket = left.take(pa.array(order)), away[order], bucket[order]
            ids, store = left["obj_id"].to_numpy(), metric.pack(_list_of(left["obj"]))
            bits = text_bits(metric, store)
            starts = np.flatnonzero(np.concatenate([[True], np.diff(bucket) != 0]))
            ends = np.concatenate([starts[1:], [len(ids)]])
            lo, hi = away[starts], away[ends - 1]
            asked = (metric.one(q) for q in _list_of(right["q_obj"]))  # one at a time: texts as queries are far larger than packed
            of = left["cp"].to_numpy()[starts].astype(np.int64)
            centers, place = np.unique(of, return_inverse=True)
            query_ids, radii = right["query_id"].to_numpy(), right["r"].to_numpy()
            ks = right["k"].to_numpy() if nearest else None
            for i, (q, r) in enumerate(zip(asked, radii.tolist(), strict=True)):
                d, reach = metric.many(q, top.store, centers)[place], r + slack
                alive = np.flatnonzero((d - reach <= hi) & (d + reach >= lo))
                if not len(alive):
                    continue
                rows = None
                if len(alive) < len(starts) or not ((d - reach <= lo) & (d + reach >= hi)).all():
                    rows = np.concatenate([np.arange(starts[x] + np.searchsorted(away[starts[x] : ends[x]], d[x] - reach), starts[x] + np.searchsorted(away[starts[x] : ends[x]], d[x] + reach, "right")) for x in alive])
                rows, x = metric.found(q, store, rows, r, bits)
                if nearest and len(rows) > ks[i]:
                    if len(rows) > 4 * ks[i] > 0:
                        near = x <= np.partition(x, ks[i] - 1)[ks[i] - 1]
                        rows, x = rows[near], x[near]
                    best = np.lexsort((ids[rows], x))[: max(ks[i], 0)]
                    rows, x = rows[best], x[best]
                found_q.append(np.full(len(rows), query_ids[i]))
                found_o.append(ids[rows])
                found_d.append(x)
        return pa.table({"query_id": np.concatenate(found_q), "obj_id": np.concatenate(found_o), "dist": np.concatenate(found_d)})

    return o.groupBy("shelf").cogroup(_asked(index, queries, shelves, fold).groupBy("shelf")).applyInArrow(meet, "query_id long, obj_id long, dist double")


def rings_range(index: RingIndex, queries: DataFrame) -> DataFrame:
    """``query_id, obj_id, dist``; exact."""
    return _met(index, queries.select(F.col("query_id").cast("long"), "q_obj", F.col("r").cast("double")))


def rings_knn(index: RingIndex, queries: DataFrame) -> DataFrame:
    """The k-th nearest sampled object gives a radius that holds k objects (all objects if the sample has fewer); then a range and a top k.

    Of a large set, that range is first asked of one in SAMPLED objects, whose k-th nearest gives a smaller radius.
    """
    sent, queries = index.sent, queries.select(F.col("query_id").cast("long"), "q_obj", F.col("k").cast("int"))

    def radius(batches):
        top = sent.value
        metric, every = top.metric, np.arange(len(top.ids))
        for b in batches:
            r = []
            for q, k in zip(b["q_obj"], b["k"], strict=True):
                d = metric.many(metric.one(q), top.store, every) if q is not None and len(every) else np.zeros(0)
                r.append(np.partition(d, int(k) - 1)[int(k) - 1] if 0 < k <= len(d) else np.inf)
            yield b.assign(r=np.array(r, float) + metric.slack)

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in queries.schema.fields)
    ranged = queries.where("k > 0").mapInPandas(radius, fields + ", r double")
    w = Window.partitionBy("query_id").orderBy("dist", "obj_id")
    if (index.bounds.agg(F.sum("n")).first()[0] or 0) > SECOND_SAMPLE:
        ranged = _kept(ranged.withColumn("_n", F.monotonically_increasing_id()))  # equal query ids are queries of their own
        first = _met(index, ranged.select(F.col("_n").alias("query_id"), "q_obj", "k", "r"), index.objects.where(F.pmod(F.xxhash64(F.lit(1), "obj_id"), F.lit(SAMPLED)) == 0))
        first = first.withColumn("_i", F.row_number().over(w)).withColumnRenamed("query_id", "_q").select("_q", "_i", F.col("dist").alias("_r"))
        ranged = ranged.join(first, (F.col("_n") == F.col("_q")) & (F.col("k") == F.col("_i")), "left").select("query_id", "q_obj", "k", F.least("r", F.col("_r") + index.metric.slack).alias("r"))
    near = _met(index, _kept(ranged)).join(queries.select(F.col("query_id").alias("_q"), "k").groupBy("_q").agg(F.max("k").alias("k")), F.col("query_id") == F.col("_q")).drop("_q")
    return near.withColumn("rank", F.row_number().over(w)).where("rank <= k").select("query_id", "obj_id", "dist", "rank")
