"""Exact range and nearest-neighbour search on the tree, a batch of queries at a time.

Indexes of up to LOCAL_OBJECTS objects are broadcast and queries are dealt to workers; larger sets go through ``rings``.
Rules (each can be switched off; answers stay the same):
R1 ball inside the query, R2 ball outside, R3 child inside by stored distance, R4 child outside by its annulus around the
center, R5 the rest of a center's chain outside, R6 all other children outside, R7 child outside by its ring around the nearest
sibling that was visited, R8 all later siblings outside by their distance from it, DT the distortion term of the lower bounds in
R4, R7 and R8, PD exclusion by the parent distance alone, K5 the grandchild's ball holds k objects. K5 compares what the balls
hold: the ball two steps down must lie nearer than any other child can.

Siblings are evaluated in blocks that grow from FIRST_BLOCK to LAST_BLOCK, with R4, R7 and R8 between blocks. Every distance that is
evaluated while an answer is looked for is counted, whether or not it turned out to be needed.

Edge cases: a query whose object or radius (k) is null, and a vector of another length than the index's or with a component
that isn't finite, finds nothing; a negative radius or k < 1 finds nothing; equal query ids are queries of their own; an
empty index answers nothing; extra columns are ignored.
"""

from __future__ import annotations

import bisect
import heapq
import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import LEAF
from ..functions.measures import page_counts
from .tree import LOCAL_OBJECTS, TreeIndex

ALL = frozenset({"R1", "R2", "R3", "R4", "R5", "R6", "R7", "R8", "DT", "K5"})
MTREE = frozenset({"R2", "PD"})
FIRST_BLOCK, LAST_BLOCK = 8, 256


@dataclass
class Cost:
    n_dist: int = 0
    n_visit: int = 0
    n_emit_free: int = 0
    n_records: int = 0
    touched: list | None = None  # leaf positions that were read, in order, where somebody asks for them


class Searcher:
    """Arrays of an index in leaf order: rows are leaf positions."""

    def __init__(self, objects: pd.DataFrame, centers: pd.DataFrame, geometry, metric, root_id: int):
        o = objects.sort_values("leaf_pos", ignore_index=True)
        self.ids = o["obj_id"].to_numpy()
        self.metric, self.geometry, self.store = metric, geometry, metric.pack(o["obj"].tolist())
        row = pd.Series(np.arange(len(o)), index=self.ids)
        self.root = int(row[root_id]) if len(o) else -1
        self.levs, self.rs = {}, {}
        for cp, levs, rs in zip(row[centers["cp_id"]].to_numpy() if len(centers) else [], centers["levs"], centers["rs"], strict=True):
            self.levs[int(cp)], self.rs[int(cp)] = [int(x) for x in levs], [int(x) for x in rs]
        self.away = o["dis2cp"].to_numpy(float)
        parent = row[o["parent_cp"]].to_numpy() if len(o) else np.zeros(0, np.int64)  # the root is its own parent
        self.children, self.records = {}, {}
        ok = np.arange(len(o)) != self.root
        key = pd.DataFrame({"p": parent[ok].astype(int), "j": o["start_lev"][ok].to_numpy(), "page": o["page_leaf"][ok].to_numpy(), "row": np.flatnonzero(ok)})
        for (p, j, page), g in key.groupby(["p", "j", "page"]):
            rows = g["row"].to_numpy()
            if page:
                self.records[p, j] = rows, self.away[rows]
            else:
                radius = np.array([self._radius(c, 0) for c in rows.tolist()])
                self.children[p, j] = rows, self.away[rows], radius
        self.parent = parent
        self.height = max((l for levs in self.levs.values() for l in levs if l < LEAF), default=1)
        self.distortion = small_distortions(self) if len(o) else {}

    def _radius(self, c: int, i: int) -> float:
        return self.geometry.radius(self.levs[c][i], root=c == self.root)

    def answerable(self, q) -> bool:
        """Does the metric define distances from this object to the index's?"""
        if q is None or isinstance(q, float) and not np.isfinite(q):
            return False
        if isinstance(self.store, np.ndarray) and self.store.ndim == 2:
            v = np.asarray(q, float)
            return v.shape == self.store.shape[1:] and bool(np.isfinite(v).all())
        return True

    def far(self, q, rows: np.ndarray, cost: Cost) -> np.ndarray:
        cost.n_dist += len(rows)
        if cost.touched is not None:
            cost.touched += rows.tolist()
        return self.metric.many(q, self.store, rows)

    def near(self, q, rows: np.ndarray, r: float, cost: Cost) -> np.ndarray:
        """As ``far`` for objects that nothing lies below: a distance above r need not be told exactly."""
        cost.n_dist += len(rows)
        if cost.touched is not None:
            cost.touched += rows.tolist()
        return self.metric.within(q, self.store, rows, r)

    def _apart(self, c: int, lev: int, rules) -> float:
        """Lower bound of the distance between a node's center, or a child's, and what lies below a later child."""
        inner = float(self.geometry.w(lev + 1))
        if "DT" in rules and (c, lev) in self.distortion:
            return max(inner, self.geometry.tree_distance(lev, self.height) / self.distortion[c, lev] - self.metric.slack)
        return inner

    def _candidates(self, c: int, lev: int, d: float, r: float, rules, slack: float):
        """Children other than the center's own: rows, distances from the center, radii, accepted mask, open mask."""
        rows, away, radius = self.children.get((c, lev), (np.zeros(0, np.int64), np.zeros(0), np.zeros(0)))
        accepted = d + away + radius <= r - slack if "R3" in rules else np.zeros(len(rows), bool)
        out = np.zeros(len(rows), bool)
        if "R4" in rules:
            low, high = self._annulus(c, lev, away, radius, rules)
            out = (d - high > r + slack) | (low - d > r + slack)
        elif "PD" in rules:
            out = np.abs(d - away) - radius > r + slack
        return rows, away, radius, accepted & ~out, ~accepted & ~out

    def _annulus(self, c: int, lev: int, away: np.ndarray, radius: np.ndarray, rules) -> tuple[np.ndarray, np.ndarray]:
        outer = self._radius(c, self.levs[c].index(lev))
        return np.maximum(self._apart(c, lev, rules), away - radius), np.minimum(outer, away + radius)

    def _visit(self, q, c: int, lev: int, d: float, rows: np.ndarray, away: np.ndarray, radius: np.ndarray, reach, rules, cost: Cost):
        """Blocks of (rows, distances) of the children that no rule excludes; reach() is the query's radius at that moment."""
        slack, outer, apart = self.metric.slack, self._radius(c, self.levs[c].index(lev)), self._apart(c, lev, rules)
        low, high = self._annulus(c, lev, away, radius, rules)
        best, best_away = d, 0.0  # the center is the first pivot
        at, size = 0, FIRST_BLOCK
        while at < len(rows):
            r = reach()
            if "R8" in rules and apart - best > r + slack:
                return
            part = np.arange(at, min(at + size, len(rows)))
            at, size = at + size, min(2 * size, LAST_BLOCK)
            if "R4" in rules:
                part = part[(d - high[part] <= r + slack) & (low[part] - d <= r + slack)]
            if "R7" in rules:
                near = np.maximum(apart, np.abs(best_away - away[part]) - radius[part])
                far = best_away + np.minimum(outer, away[part] + radius[part])
                part = part[(near - best <= r + slack) & (best - far <= r + slack)]
            if not len(part):
                continue
            x = self.far(q, rows[part], cost)
            yield rows[part], x
            i = int(x.argmin())
            if x[i] < best:
                best, best_away = float(x[i]), float(away[part[i]])

    def range(self, q, r: float, rules=ALL, cost: Cost | None = None) -> tuple[list[tuple[int, int]], np.ndarray, np.ndarray, Cost]:
        """(accepted leaf intervals, single rows, their distances, cost)."""
        cost, slack = cost or Cost(), self.metric.slack
        intervals, single, distance = [], [], []
        if self.root < 0 or not r >= 0:
            return intervals, np.zeros(0, np.int64), np.zeros(0), cost
        if not rules and not self.records:  # nothing is excluded or accepted unseen: all nodes are visited, in one go
            every = np.arange(len(self.ids))
            cost.n_visit += len(self.levs)
            x = self.far(q, every, cost)
            return intervals, every[x <= r], x[x <= r], cost
        queue = [(self.root, float(self.far(q, np.array([self.root]), cost)[0]))]
        at = 0
        while at < len(queue):
            c, d = queue[at]
            at += 1
            cost.n_visit += 1
            levs, rs = self.levs[c], self.rs[c]
            for i, lev in enumerate(levs):
                radius = self._radius(c, i)
                if lev == LEAF:
                    if d <= r:
                        single.append(c)
                        distance.append(d)
                    break
                if "R1" in rules and d + radius <= r - slack:
                    intervals.append((c, rs[i]))
                    cost.n_emit_free += rs[i] - c
                    break
                if "R2" in rules and d - radius > r + slack:
                    break
                inner = float(self.geometry.w(lev + 1))
                if not ("R6" in rules and inner - d > r + slack):
                    rows, away, around, accepted, open_ = self._candidates(c, lev, d, r, rules, slack)
                    for u in rows[accepted].tolist():
                        intervals.append((u, self.rs[u][0]))
                        cost.n_emit_free += self.rs[u][0] - u
                    for part, x in self._visit(q, c, lev, d, rows[open_], away[open_], around[open_], lambda: r, rules, cost):
                        queue.extend(zip(part.tolist(), x.tolist(), strict=True))
                    if (c, lev) in self.records:
                        rows, away = self.records[c, lev]
                        part = rows[np.searchsorted(away, d - r - slack) : np.searchsorted(away, d + r + slack, "right")]
                        cost.n_records += len(part)
                        x = self.near(q, part, r, cost)
                        single += part[x <= r].tolist()
                        distance += x[x <= r].tolist()
                if "R5" in rules and d - inner > r + slack:
                    break
        return intervals, np.array(single, np.int64), np.array(distance), cost

    def knn(self, q, k: int, rules=ALL, start: float = np.inf, cost: Cost | None = None) -> tuple[np.ndarray, np.ndarray, Cost]:
        """(rows, distances) of the k nearest by (distance, id), and the cost. start: any radius that holds k objects."""
        cost, slack = cost or Cost(), self.metric.slack
        if self.root < 0 or k < 1:
            return np.zeros(0, np.int64), np.zeros(0), cost
        best: list[tuple[float, int, int]] = []  # known distances, (distance, id, row), ascending, k at most
        bounds: list[tuple[float, int, int]] = []  # upper bounds of open nodes: (bound, node number, objects)
        r = start
        number = 0

        def shrink() -> None:
            nonlocal r
            if len(best) == k:
                r = min(r, best[-1][0])
            held, i = 0, 0
            known = [x[0] for x in best]
            for bound, _, n in bounds:
                held += n
                while i < len(known) and known[i] <= bound:
                    held, i = held + 1, i + 1
                if held >= k:
                    r = min(r, bound)
                    break

        def meet(rows, d) -> None:
            for u, x in zip(rows, d, strict=True):
                if x <= r + slack:
                    bisect.insort(best, (x, int(self.ids[u]), u))
                    del best[k:]

        heap: list = []

        def push(c: int, i: int, d: float) -> None:
            """The node's objects other than its center; the center's distance is known already."""
            nonlocal number
            n = self.rs[c][i] - c - 1
            if n > 0:
                radius = self._radius(c, i)
                number += 1
                item = (d + radius, number, n)
                bisect.insort(bounds, item)
                heapq.heappush(heap, (max(0.0, d - radius), number, c, i, d, item))

        d0 = float(self.far(q, np.array([self.root]), cost)[0])
        meet([self.root], [d0])
        push(self.root, 0, d0)
        shrink()
        while heap:
            low, _, c, i, d, item = heapq.heappop(heap)
            if low > r + slack:
                break
            bounds.remove(item)
            cost.n_visit += 1
            lev = self.levs[c][i]
            inner = float(self.geometry.w(lev + 1))
            skip = "R6" in rules and inner - d > r + slack
            if "K5" in rules and not skip and i + 2 < len(self.levs[c]):
                # the ball two steps down holds k objects within its radius of the center, all nearer than the other children
                deep = self._radius(c, i + 2)
                skip = self.rs[c][i + 2] - c >= k and d + deep <= inner - d - slack
            if not skip:
                rows, away, around, _, open_ = self._candidates(c, lev, d, r, rules - {"R3"}, slack)
                for part, x in self._visit(q, c, lev, d, rows[open_], away[open_], around[open_], lambda: r, rules, cost):
                    meet(part.tolist(), x.tolist())
                    for u, y in zip(part.tolist(), x.tolist(), strict=True):
                        push(u, 0, y)
                    shrink()
                if (c, lev) in self.records:
                    rows, away = self.records[c, lev]
                    part = rows[np.searchsorted(away, d - r - slack) : np.searchsorted(away, d + r + slack, "right")]
                    cost.n_records += len(part)
                    meet(part.tolist(), self.far(q, part, cost).tolist())
                    shrink()
            if i + 1 < len(self.levs[c]) and not ("R5" in rules and d - inner > r + slack):
                push(c, i + 1, d)
            shrink()
        out = best[:k]
        return np.array([x[2] for x in out], np.int64), np.array([x[0] for x in out]), cost

    def climb(self, row: int, k: int) -> tuple[int, int]:
        """(center, place in its chain) of the first node above a leaf that holds k objects; the root if none does."""
        c = row if row in self.levs else int(self.parent[row])
        while True:
            for i in range(len(self.levs[c]) - 1, -1, -1):
                if self.rs[c][i] - c >= k and c <= row < self.rs[c][i]:
                    return c, i
            if c == self.root:
                return c, 0
            c = int(self.parent[c])


def small_distortions(s: Searcher, share: float = 1.0) -> dict[tuple[int, int], float]:
    """(center, level): largest tree distance over true distance of a pair below, for nodes of at most share * log2 n objects."""
    limit = max(2, math.ceil(share * math.log2(max(len(s.ids), 2))))
    nodes = sorted((c, -hi, lev) for c, levs in s.levs.items() for lev, hi in zip(levs, s.rs[c], strict=True) if lev < LEAF and 2 <= hi - c <= limit)
    groups: list[list[tuple[int, int, int]]] = []  # the largest such node first, then those inside it, outer ones before inner ones
    end = -1
    for lo, hi, lev in nodes:
        if lo >= end:
            groups.append([])
            end = -hi
        groups[-1].append((lo, -hi, lev))
    out: dict[tuple[int, int], float] = {}
    for first in range(0, len(groups), 2048):
        part = groups[first : first + 2048]
        sides = [np.triu_indices(g[0][1] - g[0][0], 1) for g in part]
        a, b = (np.concatenate([x[k] + g[0][0] for x, g in zip(sides, part, strict=True)]) for k in range(2))
        d, at = s.metric.pairs(s.store, a, b), 0
        for (i, j), g in zip(sides, part, strict=True):
            base, m = g[0][0], g[0][1] - g[0][0]
            level = np.full((m, m), g[0][2])
            for lo, hi, lev in g:
                level[lo - base : hi - base, lo - base : hi - base] = lev
            ratio = np.zeros((m, m))
            w = 2 * s.geometry.w(level[i, j]) * (2 - 2.0 ** (level[i, j] - s.height))
            ratio[i, j] = w / np.maximum(d[at : at + len(i)], 1e-300)
            at += len(i)
            for lo, hi, lev in g:
                out[lo, lev] = float(ratio[lo - base : hi - base, lo - base : hi - base].max())
    return out


def searcher(index: TreeIndex) -> Searcher:
    """Collects the index's arrays; its size is checked first."""
    if "searcher" not in index.stats:
        n = index.objects.count()
        if n > LOCAL_OBJECTS:
            raise ValueError(f"{n} objects: more than {LOCAL_OBJECTS} go through rings")
        o = index.objects.select("obj_id", "obj", "leaf_pos", F.coalesce("parent_cp", "obj_id").alias("parent_cp"), "start_lev", "dis2cp", "page_leaf").toPandas()
        c = index.centers.select("cp_id", "levs", "rs").toPandas()
        index.stats["searcher"] = Searcher(o, c, index.geometry, index.metric, index.root_id)
        index.stats["sent"] = index.objects.sparkSession.sparkContext.broadcast(index.stats["searcher"])
    return index.stats["searcher"]


_COST = "n_dist long, n_visit long, n_emit_free long, n_records long"


def _dealt(queries: DataFrame) -> DataFrame:
    return queries.repartition(queries.sparkSession.sparkContext.defaultParallelism, "query_id")


def _run(index: TreeIndex, queries: DataFrame, one) -> DataFrame:
    searcher(index)
    sent = index.stats["sent"]

    def kernel(batches):
        s = sent.value
        for b in batches:
            frames = [one(s, row) for row in b.itertuples(index=False)]
            yield pd.concat(frames) if frames else pd.DataFrame(columns=["query_id", "obj_id", "dist", "n_dist", "n_visit", "n_emit_free", "n_records"])

    return _dealt(queries).mapInPandas(kernel, f"query_id long, obj_id long, dist double, {_COST}")


def _frame(query_id, ids, dist, cost: Cost) -> pd.DataFrame:
    """Answers, and a row of costs whose obj_id is null."""
    n = len(ids)
    return pd.DataFrame({
        "query_id": [query_id] * (n + 1), "obj_id": pd.array([*ids, None], "Int64"), "dist": [*dist, None],
        **{k: [0] * n + [getattr(cost, k)] for k in ("n_dist", "n_visit", "n_emit_free", "n_records")},
    })


def range_raw(index: TreeIndex, queries: DataFrame, rules=ALL, with_distance: bool = True) -> DataFrame:
    def one(s: Searcher, row) -> pd.DataFrame:
        if not s.answerable(row.q_obj) or not row.r >= 0:  # null and NaN too
            return _frame(row.query_id, [], [], Cost())
        q = s.metric.one(row.q_obj)
        intervals, single, distance, cost = s.range(q, float(row.r), rules)
        whole = np.concatenate([np.arange(lo, hi) for lo, hi in intervals]) if intervals else np.zeros(0, np.int64)
        # distances of what was accepted unseen are no cost of the search
        extra = s.metric.many(q, s.store, whole) if with_distance else np.full(len(whole), np.nan)
        return _frame(row.query_id, np.concatenate([s.ids[whole], s.ids[single]]), np.concatenate([extra, distance]), cost)

    return _run(index, queries, one)


def range_search(index: TreeIndex, queries: DataFrame, rules=ALL, with_distance: bool = True) -> DataFrame:
    """``query_id, obj_id, dist`` of all objects within r of each query of ``query_id, q_obj, r``."""
    return range_raw(index, queries, rules, with_distance).where("obj_id is not null").select("query_id", "obj_id", "dist")


def knn_raw(index: TreeIndex, queries: DataFrame, rules=ALL, starts: str | None = None) -> DataFrame:
    def one(s: Searcher, row) -> pd.DataFrame:
        if not s.answerable(row.q_obj) or not row.k >= 1:
            return _frame(row.query_id, [], [], Cost())
        rows, dist, cost = s.knn(s.metric.one(row.q_obj), int(row.k), rules, getattr(row, starts) if starts else np.inf)
        return _frame(row.query_id, s.ids[rows], dist, cost)

    return _run(index, queries, one)


def page_trace(index: TreeIndex, queries: DataFrame, record_bytes: int, page_bytes: int = 4096, cache_bytes: int = 262_144) -> DataFrame:
    """``query_id, n_dist, pages, scan_pages`` of range queries (``r``) or nearest-neighbour queries (``k``).

    Objects lie in leaf order, as ``TreeIndex.save`` writes them, page_bytes // record_bytes to a page. Every object whose distance is
    evaluated, and every one of an accepted leaf interval, is read through a least-recently-used cache that each query finds empty.
    """
    searcher(index)
    sent, per_page = index.stats["sent"], max(1, page_bytes // record_bytes)
    ranged = "r" in queries.columns

    def run(batches):
        s = sent.value
        for b in batches:
            out = []
            for row in b.itertuples(index=False):
                cost, q = Cost(touched=[]), s.metric.one(row.q_obj)
                if ranged:
                    for lo, hi in s.range(q, float(row.r), cost=cost)[0]:
                        cost.touched += range(lo, hi)
                else:
                    s.knn(q, int(row.k), cost=cost)
                out.append((row.query_id, cost.n_dist, page_counts(cost.touched, per_page, cache_bytes // page_bytes), -(-len(s.ids) // per_page)))
            yield pd.DataFrame(out, columns=["query_id", "n_dist", "pages", "scan_pages"])

    return _dealt(queries).mapInPandas(run, "query_id long, n_dist long, pages long, scan_pages long")


def ranked(answers: DataFrame) -> DataFrame:
    w = Window.partitionBy("query_id").orderBy("dist", "obj_id")
    return answers.withColumn("rank", F.row_number().over(w))


def knn_search(index: TreeIndex, queries: DataFrame, rules=ALL, starts: str | None = None) -> DataFrame:
    """``query_id, obj_id, dist, rank`` of the k nearest objects, ties by id, for ``query_id, q_obj, k``."""
    return ranked(knn_raw(index, queries, rules, starts).where("obj_id is not null").select("query_id", "obj_id", "dist"))


def costs(raw: DataFrame) -> DataFrame:
    """``query_id`` and its counters."""
    return raw.where("obj_id is null").select("query_id", "n_dist", "n_visit", "n_emit_free", "n_records")
