"""Distance functions: each as a Column expression and as a numpy kernel.

A metric's kernel works on a packed store of objects, one query object against many at a time. ``slack`` is what computed distances may
be off by; rules that exclude or accept without a distance keep that margin, so rounding never changes an answer.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from . import runs


@dataclass(frozen=True)
class Metric:
    """expr(a, b): Column of doubles. pack(list): store. many(q, store, rows): distances. one(q): query object for ``many``."""

    name: str
    sql_type: str
    expr: Callable[[Column, Column], Column]
    pack: Callable[[Sequence], object]
    many: Callable[[object, object, np.ndarray], np.ndarray]
    one: Callable[[object], object] = field(default=lambda q: q)
    is_integer: bool = False
    slack: float = 0.0
    bounded: Callable[[object, object, np.ndarray, float], np.ndarray] | None = None  # as many, but any number above a limit where the distance is
    most: float | None = None  # no distance is larger
    unit: int | None = None  # bytes of an object that count as one object where memory is shared out; None: any object is one

    def within(self, q, store, rows: np.ndarray, limit: float) -> np.ndarray:
        return self.bounded(q, store, rows, limit) if self.bounded and np.isfinite(limit) else self.many(q, store, rows)

    def found(self, q, store, rows: np.ndarray | None, r: float, bits=None) -> tuple[np.ndarray, np.ndarray]:
        """(rows, distances) of those of the rows, or of all, that lie within r; bits: what ``text_bits`` made of the store."""
        part = lambda s: s if rows is None else s[rows]
        if self.name == "hamming_bits" and _BUILT_IN.get(self.name) is self:
            x = np.bitwise_count(part(store) ^ q)
        elif bits is not None and len(q) == bits[2]:
            code, known = q == bits[1][-1], np.isin(q, bits[1])
            own, mask = (np.bitwise_or.reduce(x.astype(np.uint64) << np.arange(len(q), dtype=np.uint64)) for x in (code, known))
            x = np.bitwise_count((part(bits[0]) ^ own) & mask) + np.uint8((~known).sum())
        else:
            rows = np.arange(len(store[1] if isinstance(store, tuple) else store)) if rows is None else rows
            x = self.within(q, store, rows, r)
        # counts of bits stay bytes: against a double each would be made one
        hit = np.flatnonzero(x <= (np.uint8(min(r, 255)) if x.dtype == np.uint8 and r >= 0 else r))
        return (hit if rows is None else rows[hit]), x[hit].astype(float)

    def between(self, a, b) -> float:
        return float(self.many(self.one(a), self.pack([b]), np.zeros(1, np.int64))[0])

    def pairs(self, store, a: np.ndarray, b: np.ndarray, step: int = 1 << 16) -> np.ndarray:
        """Distances of rows a[i] and b[i] of a store."""
        if _BUILT_IN.get(self.name) is self or self.name[:1] == "L" and isinstance(store, np.ndarray):
            if isinstance(store, np.ndarray):
                both = lambda x, y: self.many(store[x], store, y)
            elif self.name == "edit":
                both = lambda x, y: _edit_pairs(store, x, y)
            elif isinstance(store, tuple):
                both = lambda x, y: (store[0][x] != store[0][y]).sum(axis=1).astype(float)
            else:
                both = None
            if both:
                return np.concatenate([both(a[i : i + step], b[i : i + step]) for i in range(0, len(a), step)] or [np.zeros(0)])
        stored = lambda r: store[0][r, : store[1][r]] if isinstance(store, tuple) else store[r]
        out, order = np.empty(len(a)), np.argsort(a, kind="stable")
        for part in np.split(order, np.flatnonzero(np.diff(a[order])) + 1) if len(a) else []:
            out[part] = self.many(stored(int(a[part[0]])), store, b[part])
        return out

    def __reduce__(self):
        """Known metrics travel by name, others with their functions."""
        if _BUILT_IN.get(self.name) is self or (self.name[:1] == "L" and self.name[1:].replace(".", "").isdigit()):
            return metric, (self.name,)
        from pyspark import cloudpickle

        own = (self.name, self.sql_type, None, self.pack, self.many, self.one, self.is_integer, self.slack)  # expressions stay on the driver
        return _loaded, (cloudpickle.dumps(own),)


def _loaded(data: bytes) -> Metric:
    from pyspark import cloudpickle

    return Metric(*cloudpickle.loads(data))


def _vectors(values: Sequence) -> np.ndarray:
    return np.array([np.asarray(v, float) for v in values], float).reshape(len(values), -1)


def _lp(name: str, expr, norm) -> Metric:
    return Metric(name, "array<double>", expr, _vectors, lambda q, s, rows: norm(s[rows] - q), lambda q: np.asarray(q, float), slack=1e-9)


def _gaps(a: Column, b: Column) -> Column:
    return F.zip_with(a.cast("array<double>"), b.cast("array<double>"), lambda x, y: F.abs(x - y))


def _total(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda s, x: s + x)


def Lp(p: float) -> Metric:
    return _lp(f"L{p:g}", lambda a, b: F.pow(_total(F.transform(_gaps(a, b), lambda x: F.pow(x, F.lit(float(p))))), F.lit(1.0 / p)), lambda d: (np.abs(d) ** p).sum(axis=1) ** (1 / p))


L1 = _lp("L1", lambda a, b: _total(_gaps(a, b)), lambda d: np.abs(d).sum(axis=1))
L2 = _lp("L2", lambda a, b: F.sqrt(_total(F.transform(_gaps(a, b), lambda x: x * x))), lambda d: np.sqrt((d * d).sum(axis=1)))
LINF = _lp("Linf", lambda a, b: F.array_max(_gaps(a, b)), lambda d: np.abs(d).max(axis=1, initial=0.0))


def _unit(v: np.ndarray) -> np.ndarray:
    return v / np.linalg.norm(v, axis=-1, keepdims=True)


def _angle_expr(a: Column, b: Column) -> Column:
    size = lambda v: F.sqrt(_total(F.transform(v.cast("array<double>"), lambda x: x * x)))
    return 2 * F.asin(F.least(F.lit(1.0), L2.expr(F.transform(a.cast("array<double>"), lambda x: x / size(a)), F.transform(b.cast("array<double>"), lambda x: x / size(b))) / 2))


ANGULAR = Metric(
    "angular", "array<double>", _angle_expr, lambda v: _unit(_vectors(v)),
    lambda q, s, rows: 2 * np.arcsin(np.minimum(1.0, np.sqrt(((s[rows] - q) ** 2).sum(axis=1)) / 2)), lambda q: _unit(np.asarray(q, float)), slack=1e-7,
)
ABS_DIFF = Metric("absdiff", "double", lambda a, b: F.abs(a - b), lambda v: np.asarray(v, float), lambda q, s, rows: np.abs(s[rows] - q), float, slack=1e-9)
HAMMING_BITS = Metric(
    "hamming_bits", "bigint", lambda a, b: F.bit_count(a.bitwiseXOR(b)).cast("double"), lambda v: np.asarray(v, np.int64).view(np.uint64),
    lambda q, s, rows: np.bitwise_count(s[rows] ^ q).astype(float), lambda q: np.int64(q).astype(np.uint64), is_integer=True,
)


class Texts(tuple):
    """(text, size) of packed texts; ``where`` tells a letter's places in each text as bits, made when first asked for and never sent."""

    #: Letters whose places are kept.
    KEPT = 64

    def __reduce__(self):
        return Texts, (tuple(self),)

    def where(self, letter: int) -> np.ndarray:
        held = self.__dict__.setdefault("_where", {})
        if letter not in held:
            if len(held) >= self.KEPT:
                held.pop(next(iter(held)))
            text, width = self[0], min(self[0].shape[1], LONGEST)
            out = np.zeros(len(text), np.uint32 if width <= 32 else np.uint64)
            for i in range(width):
                out |= (text[:, i] == letter).astype(out.dtype) << out.dtype.type(i)
            held[letter] = out
        return held[letter]


def _pack_text(values: Sequence[str]) -> Texts:
    size = np.fromiter(map(len, values), np.int64, len(values))
    out = np.zeros((len(values), int(size.max(initial=0)) + 1), np.int32)
    flat = np.frombuffer("".join(values).encode("utf-32-le", "surrogatepass"), np.int32)
    out[np.repeat(np.arange(len(values)), size), np.arange(len(flat)) - np.repeat(np.cumsum(size) - size, size)] = flat
    return Texts((out, size))


#: Letters of a text whose places fit in one number, the fewest rows for which bits are quicker, and the rows at a time that stay in a cache.
LONGEST, BY_BITS, AT_ONCE = 64, 8, 16_384


def _edit_bits(q: np.ndarray, store: Texts, rows: np.ndarray) -> np.ndarray:
    """As ``_edit_many`` for texts of LONGEST letters at most: a column of costs is held as the bits of its rises and falls, a step for each letter of q."""
    size = store[1]
    places = [store.where(c) for c in q.tolist()]
    kind = np.uint32 if store[0].shape[1] <= 32 else np.uint64
    one, bits, out = kind(1), np.dtype(kind).itemsize * 8, np.empty(len(rows))
    for lo in range(0, len(rows), AT_ONCE):
        part = rows[lo : lo + AT_ONCE]
        up, down = np.full(len(part), ~kind(0)), np.zeros(len(part), kind)
        for at in places:
            same = at[part]
            either = same | down
            flat = same & up
            flat += up
            flat ^= up
            flat |= same
            rise = ~(flat | up)
            rise |= down
            fall = up & flat
            rise <<= one
            rise |= one
            fall <<= one
            np.bitwise_or(either, rise, out=up)
            np.invert(up, out=up)
            up |= fall
            down = np.bitwise_and(rise, either, out=either)
        n = np.minimum(size[part], bits)
        own = np.where(n > 0, ~kind(0) >> (bits - np.maximum(n, 1)).astype(kind), kind(0))
        out[lo : lo + AT_ONCE] = len(q) + np.bitwise_count(up & own).astype(np.int16) - np.bitwise_count(down & own)
    return out


def _edit_many(q: np.ndarray, store, rows: np.ndarray) -> np.ndarray:
    """Many rows by bits, few or long ones all at once a letter of q at a time."""
    if len(rows) < BY_BITS or not isinstance(store, Texts):
        return _edit_lines(q, store, rows)
    out = _edit_bits(q, store, rows)
    if store[0].shape[1] > LONGEST + 1:
        long = np.flatnonzero(store[1][rows] > LONGEST)
        out[long] = _edit_lines(q, store, rows[long])
    return out


def _edit_lines(q: np.ndarray, store, rows: np.ndarray) -> np.ndarray:
    """All rows at once; insertions along a row by a running minimum of (value - position)."""
    text, size = store
    x, n = text[rows], size[rows]
    width = int(n.max(initial=0))
    place = np.arange(width + 1)
    cost = np.broadcast_to(place, (len(rows), width + 1)).astype(np.int32)
    for i, c in enumerate(q, 1):
        step = np.empty_like(cost)
        step[:, 0] = i
        np.minimum(cost[:, 1:] + 1, cost[:, :-1] + (x[:, :width] != c), out=step[:, 1:])
        cost = np.minimum.accumulate(step - place, axis=1) + place
    return cost[np.arange(len(rows)), n].astype(float)


def _edit_within(q: np.ndarray, store, rows: np.ndarray, limit: float) -> np.ndarray:
    """As ``_edit_many`` up to a limit: texts whose length differs by more are left out, and a text is given up once a whole line of costs lies above."""
    text, size = store
    top = int(limit)
    out = np.full(len(rows), top + 1.0)
    live = np.flatnonzero(np.abs(size[rows] - len(q)) <= top)
    if not len(live):
        return out
    if len(live) >= BY_BITS and isinstance(store, Texts):
        out[live] = np.minimum(_edit_many(q, store, rows[live]), top + 1)
        return out
    x, n = text[rows[live]], size[rows[live]]
    width = int(n.max())
    place = np.arange(width + 1)
    cost = np.broadcast_to(place, (len(live), width + 1)).astype(np.int32)
    for i, c in enumerate(q, 1):
        step = np.empty_like(cost)
        step[:, 0] = i
        np.minimum(cost[:, 1:] + 1, cost[:, :-1] + (x[:, :width] != c), out=step[:, 1:])
        cost = np.minimum.accumulate(step - place, axis=1) + place
        if i % 4 == 0:
            ok = cost[:, max(0, i - top) : i + top + 1].min(axis=1, initial=top + 1) <= top
            if not ok.all():
                live, x, n, cost = live[ok], x[ok], n[ok], cost[ok]
                if not len(live):
                    return out
    out[live] = np.minimum(cost[np.arange(len(live)), n], top + 1)
    return out


def _edit_pairs(store, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """As ``_edit_many``, each row with a text of its own; a row stops at the end of its text."""
    text, size = store
    x, y, n, m = text[a], text[b], size[a], size[b]
    width = int(m.max(initial=0))
    place = np.arange(width + 1)
    cost = np.broadcast_to(place, (len(a), width + 1)).astype(np.int32)
    for i in range(1, int(n.max(initial=0)) + 1):
        step = np.empty_like(cost)
        step[:, 0] = i
        np.minimum(cost[:, 1:] + 1, cost[:, :-1] + (y[:, :width] != x[:, i - 1 : i]), out=step[:, 1:])
        cost = np.where((n >= i)[:, None], np.minimum.accumulate(step - place, axis=1) + place, cost)
    return cost[np.arange(len(a)), m].astype(float)


def _codes(q: str) -> np.ndarray:
    return np.frombuffer(q.encode("utf-32-le", "surrogatepass"), np.int32)


EDIT = Metric("edit", "string", lambda a, b: F.levenshtein(a, b).cast("double"), _pack_text, _edit_many, _codes, is_integer=True, bounded=_edit_within)


def _hamming_text(q: np.ndarray, store, rows: np.ndarray) -> np.ndarray:
    return (store[0][rows][:, : len(q)] != q).sum(axis=1).astype(float)


HAMMING_TEXT = Metric(
    "hamming_text", "string", lambda a, b: F.aggregate(F.zip_with(F.split(a, ""), F.split(b, ""), lambda x, y: F.when(x == y, 0).otherwise(1)), F.lit(0), lambda s, x: s + x).cast("double"),
    _pack_text, _hamming_text, _codes, is_integer=True,
)


def text_bits(m: Metric, store) -> tuple[np.ndarray, np.ndarray, int] | None:
    """(codes, letters, length) of texts of one length up to 64 that have two letters at most, for Hamming distances by counting bits; else None."""
    if m is not HAMMING_TEXT or not len(store[1]) or not 0 < store[1][0] <= 64 or (store[1] != store[1][0]).any():
        return None
    text = store[0][:, : store[1][0]]
    letters = np.array([text.min(), text.max()])
    if not ((text == letters[0]) | (text == letters[1])).all():
        return None
    out = np.zeros(len(text), np.uint64)
    for i in range(text.shape[1]):
        out |= (text[:, i] == letters[1]).astype(np.uint64) << np.uint64(i)
    return out, letters, text.shape[1]


def _jaccard(q: frozenset, store, rows: np.ndarray) -> np.ndarray:
    def one(s: frozenset) -> float:
        union = len(q | s)
        return 1 - len(q & s) / union if union else 0.0

    return np.fromiter((one(store[i]) for i in rows), float, len(rows))


JACCARD = Metric(
    "jaccard", "array<string>", lambda a, b: 1 - F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b)), lambda v: [frozenset(x) for x in v], _jaccard, frozenset, slack=1e-12,
)


def _no_expr(a: Column, b: Column) -> Column:
    raise NotImplementedError("packed texts have no distance as a Column")


#: As JACCARD on the sets of runs of three words; objects are packed texts.
JACCARD_RUNS = Metric("jaccard_runs", "binary", _no_expr, runs.Runs, runs.jaccard, runs.Asked, slack=1e-12, most=1.0, unit=64)

_BUILT_IN: dict[str, Metric] = {m.name: m for m in (L1, L2, LINF, ANGULAR, ABS_DIFF, HAMMING_BITS, HAMMING_TEXT, EDIT, JACCARD, JACCARD_RUNS)}
_REGISTRY: dict[str, Metric] = dict(_BUILT_IN)


def register_metric(name: str, distance: Callable[[object, object], float], sql_type: str, expr=None, slack: float = 1e-9) -> Metric:
    """A metric from a Python function of two objects; its Column form is an Arrow-batched UDF unless one is given."""

    def many(q, store, rows):
        return np.fromiter((distance(q, store[i]) for i in rows), float, len(rows))

    def by_udf(a: Column, b: Column) -> Column:
        def run(x: pd.Series, y: pd.Series) -> pd.Series:
            return pd.Series([float(distance(p, q)) for p, q in zip(x, y, strict=True)])

        return F.pandas_udf(run, "double")(a, b)

    _REGISTRY[name] = Metric(name, sql_type, expr or by_udf, list, many, slack=slack)
    return _REGISTRY[name]


def metric(name: str) -> Metric:
    if name not in _REGISTRY and name[:1] == "L":
        return Lp(float(name[1:]))
    return _REGISTRY[name]
