"""Search by tree distances alone: a lower bound of the true distance is the tree distance over a stretch; what passes it is refined.

A query that is no object of the index takes the leaf that routing gives it: at each center its level, then the first child that captures
it. With a stretch measured on the index's own pairs the answers for its objects are exact; for other queries they are as good as the stretch is.
A null query object, one that the metric isn't defined for, and an empty index give no answers.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from ..functions.geometry import LEAF
from ..functions.measures import common_levels
from .search import Cost, Searcher, _dealt, _frame, searcher
from .tree import TreeIndex


def levels_of(s: Searcher, q, cost: Cost) -> np.ndarray:
    """For every leaf, the level of its lowest common ancestor with the leaf that the query is routed to."""
    out, c, least = np.ones(len(s.ids), np.int64), s.root, 1
    d = float(s.far(q, np.array([c]), cost)[0])
    while True:
        if d == 0:
            out = common_levels(s, c)
            out[c] = LEAF
            return out
        own = max(int(s.geometry.level_of(np.array([d]))[0]), least)
        for lev, hi in zip(s.levs[c], s.rs[c], strict=True):
            out[c:hi] = np.maximum(out[c:hi], min(lev, own))
            if lev >= own:
                break
        rows = np.concatenate([part[c, own][0] for part in (s.children, s.records) if (c, own) in part] or [np.zeros(0, np.int64)])
        x = s.far(q, rows, cost) if len(rows) else np.zeros(0)
        hit = np.flatnonzero(x <= float(s.geometry.w(own + 1)))
        hit = hit[[int(rows[i]) in s.levs for i in hit.tolist()]] if len(hit) else hit
        if not len(hit):
            return out
        c, d, least = int(rows[hit[0]]), float(x[hit[0]]), own + 1


def _bounds(s: Searcher, q, stretch: float, cost: Cost) -> np.ndarray:
    level = levels_of(s, q, cost)
    same = level >= LEAF
    low = 2 * s.geometry.w(np.where(same, 1, level)) * (2 - 2.0 ** (np.where(same, 1, level) - s.height)) / stretch
    return np.where(same, 0.0, low)


def nearest(s: Searcher, q, k: int, stretch: float) -> tuple[np.ndarray, np.ndarray, Cost]:
    """Leaves in order of their bounds, a level at a time, until the next bound exceeds the k-th distance."""
    cost = Cost()
    low = _bounds(s, q, stretch, cost)
    rows, dist = np.zeros(0, np.int64), np.zeros(0)
    for b in np.unique(low).tolist():
        if len(rows) == k and b > dist[-1] + s.metric.slack:
            break
        part = np.flatnonzero(low == b)
        rows, dist = np.concatenate([rows, part]), np.concatenate([dist, s.far(q, part, cost)])
        first = np.lexsort((s.ids[rows], dist))[:k]
        rows, dist = rows[first], dist[first]
    return rows, dist, cost


def within(s: Searcher, q, r: float, stretch: float) -> tuple[np.ndarray, np.ndarray, Cost]:
    cost = Cost()
    part = np.flatnonzero(_bounds(s, q, stretch, cost) <= r + s.metric.slack)
    d = s.far(q, part, cost)
    return part[d <= r], d[d <= r], cost


def contractive_raw(index: TreeIndex, queries: DataFrame, stretch: float) -> DataFrame:
    """Answers and a row of costs of queries with ``r`` (range) or ``k`` (nearest), as ``search.range_raw`` gives them."""
    searcher(index)
    sent, ranged = index.stats["sent"], "r" in queries.columns

    def run(batches):
        s = sent.value
        for b in batches:
            out = [pd.DataFrame(columns=["query_id", "obj_id", "dist", "n_dist", "n_visit", "n_emit_free", "n_records"])]
            for row in b.itertuples(index=False):
                bound = row.r if ranged else row.k
                if s.root < 0 or not s.answerable(row.q_obj) or not bound >= (0 if ranged else 1):
                    out.append(_frame(row.query_id, [], [], Cost()))
                    continue
                rows, dist, cost = within(s, s.metric.one(row.q_obj), float(bound), stretch) if ranged else nearest(s, s.metric.one(row.q_obj), int(bound), stretch)
                out.append(_frame(row.query_id, s.ids[rows], dist, cost))
            yield pd.concat(out[1:] or out)

    return _dealt(queries).mapInPandas(run, "query_id long, obj_id long, dist double, n_dist long, n_visit long, n_emit_free long, n_records long")
