"""Blockwise suffix sorting with a difference cover.

Suffixes are cut into buckets by splitters; one bucket is sorted at a time, so working memory is bounded by a bucket
and not by the text. In a bucket the first 16 bytes decide. Suffixes that agree on these are told apart by a difference
cover modulo 16: for any two positions there is a shift below 16 that takes both into the cover, whose suffixes were ranked beforehand
over DEPTH bytes by doubling. One comparison of ranks so settles a tie of any length up to DEPTH.
"""

from __future__ import annotations

import numpy as np

U = np.uint64
PERIOD = 16
#: The differences of these give every residue modulo 16.
COVER = (0, 1, 2, 5, 8)
DEPTH = 64
BUCKET = 1 << 18

_PLACE = np.full(PERIOD, -1)
_PLACE[list(COVER)] = np.arange(len(COVER))
#: For residues a and b: the least shift that takes both into the cover.
_SHIFT = np.array([[next(d for d in range(PERIOD) if _PLACE[(a + d) % PERIOD] >= 0 and _PLACE[(b + d) % PERIOD] >= 0) for b in range(PERIOD)] for a in range(PERIOD)])


def words_at(text: np.ndarray) -> np.ndarray:
    """The 8 bytes from each position as a number, most significant first; zeros after the end."""
    b = np.concatenate([text, np.zeros(8, np.uint8)])
    pair = b[:-1].astype(np.uint16) << np.uint16(8) | b[1:]
    four = pair[:-2].astype(np.uint32) << np.uint32(16) | pair[2:]
    return four[:-4].astype(U)[: len(text)] << U(32) | four[4:][: len(text)]


def _dense(order: np.ndarray, changed: np.ndarray) -> np.ndarray:
    rank = np.empty(len(order), np.int64)
    rank[order] = np.cumsum(changed)
    return rank


def cover_ranks(w: np.ndarray) -> np.ndarray:
    """Ranks over DEPTH bytes of the cover's suffixes, in the order of their positions, and as many zeros as doubling needs."""
    n = len(w)
    periods = -(-n // PERIOD)
    at = (np.arange(periods)[:, None] * PERIOD + np.array(COVER)[None, :]).ravel()
    high = np.where(at < n, w[np.minimum(at, n - 1)], U(0))
    low = np.where(at + 8 < n, w[np.minimum(at + 8, n - 1)], U(0))
    order = np.lexsort((low, high))
    changed = np.ones(len(at), np.int64)
    changed[1:] = (high[order[1:]] != high[order[:-1]]) | (low[order[1:]] != low[order[:-1]])
    rank = _dense(order, changed)
    width = PERIOD
    while width < DEPTH:
        step = len(COVER) * width // PERIOD
        key = rank << 32
        key[:-step] |= rank[step:]
        order = np.argsort(key)
        changed = np.ones(len(at), np.int64)
        changed[1:] = key[order[1:]] != key[order[:-1]]
        rank = _dense(order, changed)
        width *= 2
    return np.concatenate([rank, np.zeros(2 * len(COVER), np.int64)])


def _settle(pos: np.ndarray, tied: np.ndarray, ranks: np.ndarray) -> np.ndarray:
    """Order of pos, whose runs of equal ``tied`` are still open: three-way quicksort of all runs at once."""
    order = np.arange(len(pos))
    size = np.bincount(tied)
    slots = np.flatnonzero(size[tied] > 1)  # places whose content isn't settled
    run = tied[slots]
    while len(slots):
        head = np.flatnonzero(np.concatenate([[True], run[1:] != run[:-1]]))
        n = np.diff(np.append(head, len(run)))
        own = pos[order[slots]]
        pivot = np.repeat(own[head + n // 2], n)
        shift = _SHIFT[own % PERIOD, pivot % PERIOD]
        a, b = own + shift, pivot + shift
        side = np.sign(ranks[a // PERIOD * len(COVER) + _PLACE[a % PERIOD]] - ranks[b // PERIOD * len(COVER) + _PLACE[b % PERIOD]])
        key = np.repeat(np.arange(len(head)) * 3, n) + side + 1
        by = np.argsort(key, kind="stable")
        order[slots] = order[slots[by]]
        key = key[by]
        size = np.bincount(key)
        left = (key % 3 != 1) & (size[key] > 1)
        slots, run = slots[left], key[left]
    return order


def sorted_buckets(text: np.ndarray, starts: np.ndarray, bucket: int = BUCKET):
    """Yields arrays of indices into ``starts``: the suffixes in lexicographic order over DEPTH bytes at least, bucket by bucket."""
    if not len(starts):
        return
    w = words_at(text)
    ranks = cover_ranks(w)
    first = w[starts]
    parts = -(-len(starts) // bucket)
    if parts > 1:
        sample = np.sort(first[:: max(1, len(first) // (parts * 64))])
        splitters = np.unique(sample[np.linspace(0, len(sample) - 1, parts + 1).astype(int)[1:-1]])
    else:
        splitters = first[:0]
    which = np.searchsorted(splitters, first, "right")
    for k in range(len(splitters) + 1):
        mine = np.flatnonzero(which == k) if len(splitters) else np.arange(len(starts))
        if not len(mine):
            continue
        pos = starts[mine]
        high, low = first[mine], np.where(pos + 8 < len(w), w[np.minimum(pos + 8, len(w) - 1)], U(0))
        order = np.lexsort((low, high))
        pos, high, low = pos[order], high[order], low[order]
        tied = np.concatenate([[0], np.cumsum((high[1:] != high[:-1]) | (low[1:] != low[:-1]))])
        yield mine[order[_settle(pos, tied, ranks)]]


def equal_windows(text: np.ndarray, starts: np.ndarray, width: int, bucket: int = BUCKET) -> np.ndarray:
    """A number for each start; equal numbers where the ``width`` bytes from there are equal (16 <= width <= DEPTH)."""
    out = np.zeros(len(starts), np.int64)
    w = words_at(text)
    seen = 0
    for ranked in sorted_buckets(text, starts, bucket):
        a = starts[ranked]
        differs = np.zeros(len(a), bool)
        differs[0] = True
        for at in [*range(0, width - 8, 8), width - 8]:
            x = w[a + at]
            differs[1:] |= x[1:] != x[:-1]
        group = np.cumsum(differs)
        out[ranked] = group + seen
        seen += int(group[-1])
    return out
