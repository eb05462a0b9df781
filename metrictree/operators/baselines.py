"""Stand-ins for the families of indexes that the tree is compared with. Each is built over a packed store and answers by best-first
expansion: a node yields children with lower bounds, a leaf yields rows with lower bounds of their own; true distances are counted.
"""

from __future__ import annotations

import bisect
import heapq
import pickle
import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import Metric
from .lipschitz import pick_pivots
from .search import Cost, _dealt, _frame, ranked
from .tree import LOCAL_OBJECTS

#: Pivots are chosen among so many first objects.
PIVOT_SAMPLE = 200


class Baseline:
    def __init__(self, ids: np.ndarray, values: list, metric: Metric, **options):
        self.ids, self.metric, self.store, self.values = ids, metric, metric.pack(values), values
        self.n, self.options, self.build_dist = len(ids), options, 0
        self.everything = np.arange(self.n)
        self.top = self.build(**options) if self.n else None

    def build(self, **options):
        raise NotImplementedError

    def expand(self, node, q, r: float, cost: Cost) -> list[tuple[float, tuple]]:
        """(lower bound, node) of the children; ('rows', rows, lower bounds) for objects, ('known', row, distance) for centers met."""
        raise NotImplementedError

    def between(self, row: int, rows: np.ndarray) -> np.ndarray:
        self.build_dist += len(rows)
        return self.metric.many(self.metric.one(self.values[row]), self.store, rows)

    def far(self, q, rows, cost: Cost) -> np.ndarray:
        cost.n_dist += len(rows)
        return self.metric.many(q, self.store, np.asarray(rows, np.int64))

    def range(self, q, r: float) -> tuple[np.ndarray, np.ndarray, Cost]:
        cost, rows, dist = Cost(), [], []
        todo = [self.top] if self.n else []
        slack = self.metric.slack
        while todo:
            cost.n_visit += 1
            for low, node in self.expand(todo.pop(), q, r + slack, cost):
                if low > r + slack:
                    continue
                if node[0] == "known":
                    if node[2] <= r:
                        rows.append(node[1])
                        dist.append(node[2])
                elif node[0] == "rows":
                    part = node[1][node[2] <= r + slack]
                    x = self.far(q, part, cost) if len(part) else np.zeros(0)
                    rows += part[x <= r].tolist()
                    dist += x[x <= r].tolist()
                else:
                    todo.append(node)
        return np.array(rows, np.int64), np.array(dist, float), cost

    def knn(self, q, k: int) -> tuple[np.ndarray, np.ndarray, Cost]:
        cost, best, slack, number = Cost(), [], self.metric.slack, 0
        heap = [(0.0, 0, self.top)] if self.n and k > 0 else []

        def reach() -> float:
            return (best[-1][0] if len(best) == k else np.inf) + slack

        def meet(row, d) -> None:
            bisect.insort(best, (float(d), int(self.ids[row]), int(row)))
            del best[k:]

        while heap:
            low, _, node = heapq.heappop(heap)
            if low > reach():
                break
            if node[0] == "rows":
                part = node[1][node[2] <= reach()]
                if len(part):
                    for u, x in zip(part, self.far(q, part, cost), strict=True):
                        meet(u, x)
                continue
            cost.n_visit += 1
            for bound, child in self.expand(node, q, reach(), cost):
                if child[0] == "known":
                    meet(child[1], child[2])
                elif bound <= reach():
                    number += 1
                    heapq.heappush(heap, (float(bound), number, child))
        return np.array([b[2] for b in best], np.int64), np.array([b[0] for b in best]), cost

    def spread(self, m: int) -> list[int]:
        """m pivots, by one choice for all families: that of ``lipschitz.select_pivots``, on the same first objects."""
        first = np.arange(min(self.n, PIVOT_SAMPLE))
        return pick_pivots(np.array([self.between(x, first) for x in first.tolist()]).reshape(len(first), len(first)), m)


class PivotTree(Baseline):
    """Rings of equal size by distance to a vantage point, recursively."""

    def build(self, arity: int = 4, leaf: int = 16):
        def node(rows):
            if len(rows) <= leaf:
                return ("rows", rows, np.zeros(len(rows)))
            v, rest = int(rows[0]), rows[1:]
            d = self.between(v, rest)
            order = np.argsort(d, kind="stable")
            rings = [(float(d[p].min()), float(d[p].max()), rest[p]) for p in np.array_split(order, arity) if len(p)]
            return ("node", v, [(lo, hi, node(p)) for lo, hi, p in rings])

        return ("node", None, [(0.0, np.inf, node(self.everything))])

    def expand(self, n, q, r, cost):
        if n[0] == "rows":
            return [(0.0, n)]
        if n[1] is None:
            return [(0.0, c) for _, _, c in n[2]]
        d = float(self.far(q, [n[1]], cost)[0])
        return [(0.0, ("known", n[1], d)), *((max(0.0, d - hi, lo - d), c) for lo, hi, c in n[2])]


class BisectorTree(Baseline):
    """Two centers a node, covering radii, every object with the nearer center."""

    def build(self, leaf: int = 16):
        def node(rows):
            if len(rows) <= leaf:
                return ("rows", rows, np.zeros(len(rows)))
            a = int(rows[0])
            da = self.between(a, rows)
            b = int(rows[da.argmax()])
            db = self.between(b, rows)
            if not da.max() > 0:
                return ("rows", rows, np.zeros(len(rows)))
            mine = da <= db
            sides = [(c, float(d[m].max()), node(rows[m & (rows != c)])) for c, d, m in ((a, da, mine), (b, db, ~mine))]
            return ("node", sides)

        return node(self.everything)

    def expand(self, n, q, r, cost):
        if n[0] == "rows":
            return [(0.0, n)]
        d = self.far(q, [c for c, _, _ in n[1]], cost)
        out = [(0.0, ("known", c, float(x))) for (c, _, _), x in zip(n[1], d, strict=True)]
        return out + [(max(0.0, d[i] - n[1][i][1], (d[i] - d[1 - i]) / 2), n[1][i][2]) for i in (0, 1)]


class RingBuckets(Baseline):
    """Buckets of discretised distances to a few pivots."""

    def build(self, pivots: int = 4, rings: int = 8):
        self.pivots = self.spread(pivots)
        c = np.stack([self.between(p, self.everything) for p in self.pivots], axis=1)
        self.width = max(float(c.max()) / rings, 1e-12)
        cell = np.floor(c / self.width).astype(np.int64)
        _, which = np.unique(cell, axis=0, return_inverse=True)
        order = np.argsort(which, kind="stable")
        heads = np.flatnonzero(np.concatenate([[True], np.diff(which[order]) > 0]))
        groups = np.split(order, heads[1:])
        self.buckets = [(c[g].min(axis=0), c[g].max(axis=0), g) for g in groups]
        return ("node",)

    def expand(self, n, q, r, cost):
        d = self.far(q, self.pivots, cost)
        return [(max(0.0, float(np.maximum(lo - d, d - hi).max())), ("rows", g, np.zeros(len(g)))) for lo, hi, g in self.buckets]


class PiecewiseKeyModel:
    """Straight pieces from key to position with an error of eps at most."""

    def __init__(self, keys: np.ndarray, eps: int = 16):
        self.eps, self.pieces, start = eps, [], 0
        lo, hi = -np.inf, np.inf
        for i in range(1, len(keys) + 1):
            if i < len(keys):
                dx = float(keys[i]) - float(keys[start])
                if dx == 0:
                    if i - start <= eps:
                        continue
                else:
                    low, high = max(lo, (i - start - eps) / dx), min(hi, (i - start + eps) / dx)
                    if low <= high:
                        lo, hi = low, high
                        continue
            slope = 0.0 if not np.isfinite(lo + hi) else (lo + hi) / 2
            self.pieces.append((float(keys[start]), start, slope))
            start, lo, hi = i, -np.inf, np.inf
        self.first = [p[0] for p in self.pieces]

    def position(self, key: float) -> int:
        i = max(0, bisect.bisect_right(self.first, key) - 1)
        x, at, slope = self.pieces[i]
        return int(at + slope * (key - x))


class PivotKeyIndex(Baseline):
    """Pivot grid cells as one Z-order key; pages of sorted keys with the bounds of their coordinates. learned: a piecewise model finds the page."""

    def build(self, pivots: int = 4, bits: int = 6, page: int = 32, learned: bool = False):
        self.pivots = self.spread(pivots)
        c = np.stack([self.between(p, self.everything) for p in self.pivots], axis=1)
        self.scale = (2**bits - 1) / max(float(c.max()), 1e-12)
        self.bits = bits
        keys = self.key(c)
        order = np.argsort(keys, kind="stable")
        self.keys, self.page, self.coords = keys[order], page, c
        self.pages = [(c[g].min(axis=0), c[g].max(axis=0), g) for g in np.split(order, range(page, len(order), page))]
        self.model = PiecewiseKeyModel(self.keys) if learned else None
        return ("node",)

    def key(self, c: np.ndarray) -> np.ndarray:
        cell = np.clip(np.floor(c * self.scale), 0, 2**self.bits - 1).astype(np.int64)
        out = np.zeros(len(c), np.int64)
        for b in range(self.bits):
            for j in range(c.shape[1]):
                out |= (cell[:, j] >> b & 1) << (b * c.shape[1] + j)
        return out

    def expand(self, n, q, r, cost):
        d = self.far(q, self.pivots, cost)
        first, last = 0, len(self.pages)
        if np.isfinite(r):  # the key of a box's corners bounds the keys inside
            low, high = self.key(np.stack([d - r, d + r]))
            if self.model:
                lo = self.model.position(low)
                hi = self.model.position(high)
                while lo > 0 and self.keys[min(lo, self.n - 1)] >= low:
                    lo -= self.model.eps
                while hi < self.n and self.keys[max(hi, 0)] <= high:
                    hi += self.model.eps
                lo, hi = max(lo, 0), min(hi, self.n)
            else:
                lo, hi = np.searchsorted(self.keys, low), np.searchsorted(self.keys, high, "right")
            first, last = int(lo) // self.page, -(-int(hi) // self.page)
        out = []
        for lo, hi, g in self.pages[first:last]:
            bound = float(np.maximum(lo - d, d - hi).max())
            out.append((max(0.0, bound), ("rows", g, np.abs(self.coords[g] - d).max(axis=1))))
        return out


class BallTreeMT(Baseline):
    """Balanced balls with routing objects, covering radii and parent distances; pivots add rings of each ball around them."""

    def build(self, capacity: int = 16, pivots: int = 0):
        self.pivots = self.spread(pivots) if pivots else []
        self.coords = np.stack([self.between(p, self.everything) for p in self.pivots], axis=1) if pivots else np.zeros((self.n, 0))

        def ball(rows, router, parent):
            d = self.between(router, rows)
            away = float(self.between(parent, np.array([router]))[0]) if parent is not None else 0.0
            c = self.coords[rows]
            bounds = (c.min(axis=0), c.max(axis=0))
            if len(rows) <= capacity:
                return (router, float(d.max(initial=0)), away, bounds, ("rows", rows, d))
            seeds, near = [router], d.copy()
            while len(seeds) < capacity // 2 and near.max() > 0:
                seeds.append(int(rows[near.argmax()]))
                near = np.minimum(near, self.between(seeds[-1], rows))
            table = np.stack([self.between(s, rows) for s in seeds])
            own = table.argmin(axis=0)
            if len(seeds) < 2:
                return (router, float(d.max()), away, bounds, ("rows", rows, d))
            return (router, float(d.max()), away, bounds, ("node", router, [ball(rows[own == i], s, router) for i, s in enumerate(seeds) if (own == i).any()]))

        return ("node", None, [ball(self.everything, 0, None)])

    def expand(self, n, q, r, cost):
        if n[0] == "root":
            return n[1]
        if n[0] == "leaf":
            return [(0.0, n[1])]
        d_parent, entries = (n[3], n[2]) if len(n) > 3 else (None, n[2])
        dp = n[4] if len(n) > 4 else self.far(q, self.pivots, cost) if self.pivots else np.zeros(0)
        out = []
        for router, radius, away, (lo, hi), inner in entries:
            low = max(0.0, float(np.maximum(lo - dp, dp - hi).max())) if len(dp) else 0.0
            if d_parent is not None:
                low = max(low, abs(d_parent - away) - radius)
            if low > r:
                continue
            d = float(self.far(q, [router], cost)[0])
            low = max(low, d - radius)
            if inner[0] == "rows":
                out.append((low, ("rows", inner[1], np.abs(inner[2] - d))))
            else:
                out.append((low, ("node", router, inner[2], d, dp)))
        return out


class ClusterList(Baseline):
    """Centers in sequence, each with its nearest objects; the search ends where the query ball lies inside a cluster."""

    def build(self, bucket: int = 64):
        self.clusters, left = [], self.everything
        while len(left):
            c = int(left[0])
            d = self.between(c, left)
            near = np.flatnonzero(d <= np.partition(d, bucket)[bucket]) if len(d) > bucket else np.arange(len(d))
            order = near[np.argsort(d[near], kind="stable")[: bucket + 1]]
            self.clusters.append((c, float(d[order].max()), left[order], d[order]))
            keep = np.ones(len(left), bool)
            keep[order] = False
            left = left[keep]
        return ("node", 0)

    def expand(self, n, q, r, cost):
        i = n[1]
        if i >= len(self.clusters):
            return []
        c, radius, rows, away = self.clusters[i]
        d = float(self.far(q, [c], cost)[0])
        out = [(max(0.0, d - radius), ("rows", rows, np.abs(away - d)))]
        return out if d + r < radius else [*out, (0.0, ("node", i + 1))]


class ApproxTree(Baseline):
    """Spatial approximation: neighbours nearer to the center than to each other; small groups stay clusters."""

    def build(self, cluster: int = 16):
        def node(c, rows):
            if len(rows) <= cluster:
                return ("rows", rows, np.zeros(len(rows)))
            d = self.between(c, rows)
            order = np.argsort(d, kind="stable")
            near, table = [], []
            for i in order.tolist():
                if all(t[i] > d[i] for t in table):
                    near.append(int(rows[i]))
                    table.append(self.between(near[-1], rows))
            own = np.stack(table).argmin(axis=0)
            inner = ~np.isin(rows, near)
            return ("node", c, [(u, float(table[j][own == j].max(initial=0)), node(u, rows[inner & (own == j)])) for j, u in enumerate(near)])

        return ("node", None, [(0, np.inf, node(0, self.everything[1:]))])

    def expand(self, n, q, r, cost):
        if n[0] == "rows":
            return [(0.0, n)]
        d = self.far(q, [u for u, _, _ in n[2]], cost)
        nearest = float(d.min())
        out = [(0.0, ("known", u, float(x))) for (u, _, _), x in zip(n[2], d, strict=True)]
        return out + [(max(0.0, x - radius, (x - nearest) / 2), inner) for (_, radius, inner), x in zip(n[2], d, strict=True)]


FAMILIES = {
    "pivot_tree": (PivotTree, {}), "bisector": (BisectorTree, {}), "ring_buckets": (RingBuckets, {}), "pivot_key": (PivotKeyIndex, {}),
    "pivot_key_learned": (PivotKeyIndex, {"learned": True}), "balltree": (BallTreeMT, {}), "balltree_pivots": (BallTreeMT, {"pivots": 5}),
    "cluster_list": (ClusterList, {}), "approx_tree": (ApproxTree, {}),
}


def _bytes(index: Baseline) -> int:
    own = {k: v for k, v in vars(index).items() if k not in ("ids", "metric", "store", "values", "options", "everything", "n", "build_dist")}
    return len(pickle.dumps(own, pickle.HIGHEST_PROTOCOL))


def built_by_parts(dealt: DataFrame, metric: Metric) -> DataFrame:
    """``method, seconds, n_dist, bytes`` of an index of every family for each ``_part`` of the objects, summed; a task builds an index."""

    def build(rows: pd.DataFrame) -> pd.DataFrame:
        cls, given = FAMILIES[rows["method"].iloc[0]]
        rows = rows.sort_values(["prio", "obj_id"], ignore_index=True)
        start = time.time()
        index = cls(rows["obj_id"].to_numpy(), rows["obj"].tolist(), metric, **given)
        return pd.DataFrame({"method": rows["method"].iloc[:1], "seconds": time.time() - start, "n_dist": index.build_dist, "bytes": _bytes(index)})

    each = dealt.select("obj_id", "obj", "prio", "_part", F.explode(F.array(*map(F.lit, FAMILIES))).alias("method"))
    parts = each.groupBy("_part", "method").applyInPandas(build, "method string, seconds double, n_dist long, bytes long")
    return parts.groupBy("method").agg(F.sum("seconds").alias("seconds"), F.sum("n_dist").alias("n_dist"), F.sum("bytes").alias("bytes"))


class Family:
    """A baseline over a DataFrame of objects, built in the driver's memory behind a check of its size and broadcast."""

    def __init__(self, objs: DataFrame, metric: Metric, name: str, **options):
        cls, given = FAMILIES[name]
        n = objs.count()
        if n > LOCAL_OBJECTS:
            raise ValueError(f"{n} objects: more than {LOCAL_OBJECTS}")
        rows = objs.orderBy("prio", "obj_id").select("obj_id", "obj").toPandas()
        start = time.time()
        self.index = cls(rows["obj_id"].to_numpy(), rows["obj"].tolist(), metric, **given | options)
        self.seconds = time.time() - start
        self.sent = objs.sparkSession.sparkContext.broadcast(self.index)

    def built(self) -> tuple[float, int, int]:
        """Seconds and distances of the build, and serialised bytes of what it adds to the objects."""
        return self.seconds, self.index.build_dist, _bytes(self.index)

    def _run(self, queries: DataFrame, one) -> DataFrame:
        sent = self.sent

        def kernel(batches):
            for b in batches:
                frames = [one(sent.value, row) for row in b.itertuples(index=False)]
                yield pd.concat(frames) if frames else pd.DataFrame(columns=["query_id", "obj_id", "dist", "n_dist", "n_visit", "n_emit_free", "n_records"])

        return _dealt(queries).mapInPandas(kernel, "query_id long, obj_id long, dist double, n_dist long, n_visit long, n_emit_free long, n_records long")

    def range_raw(self, queries: DataFrame) -> DataFrame:
        def one(index, row):
            rows, dist, cost = index.range(index.metric.one(row.q_obj), float(row.r))
            return _frame(row.query_id, index.ids[rows], dist, cost)

        return self._run(queries, one)

    def knn_raw(self, queries: DataFrame) -> DataFrame:
        def one(index, row):
            rows, dist, cost = index.knn(index.metric.one(row.q_obj), int(row.k))
            return _frame(row.query_id, index.ids[rows], dist, cost)

        return self._run(queries, one)

    def range(self, queries: DataFrame) -> DataFrame:
        return self.range_raw(queries).where("obj_id is not null").select("query_id", "obj_id", "dist")

    def knn(self, queries: DataFrame) -> DataFrame:
        return ranked(self.knn_raw(queries).where("obj_id is not null").select("query_id", "obj_id", "dist"))
