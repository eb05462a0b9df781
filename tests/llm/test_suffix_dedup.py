import hashlib
import random

import numpy as np
import pytest

from metrictree.llm import suffix_dedup as S
from metrictree.llm import suffix_sort as X


def brute(rows):
    first = {}
    coded = [(float("inf") if i is None else i, (t or "").encode()) for i, t in rows]
    for i, b in coded:
        for p in range(len(b) - 49):
            k = b[p : p + 50]
            first[k] = min(first.get(k, i), i)
    out = []
    for i, b in coded:
        gone = bytearray(len(b))
        for p in range(len(b) - 49):
            if first[b[p : p + 50]] < i:
                gone[p : p + 50] = b"\1" * 50
        spans = sum(1 for j in range(len(b)) if gone[j] and (not j or not gone[j - 1]))
        left = bytes(c for c, g in zip(b, gone, strict=True) if not g)
        out.append((None if i == float("inf") else i, len(b), sum(gone), spans, hashlib.sha256(left).hexdigest()))
    return sorted(map(str, out))


def cases():
    rng = random.Random(3)
    rows = [(i, "".join(rng.choice("abcdé") for _ in range(rng.randint(0, 400)))) for i in range(60)]
    for i in range(60, 140):
        a, b = rows[rng.randrange(60)][1], rows[rng.randrange(60)][1]
        rows.append((rng.choice([i, i, i, 5, None]), a[rng.randint(0, 100) : rng.randint(100, 400)] + rng.choice(["", "x", "aaaa" * 30]) + b[rng.randint(0, 200) :]))
    return [*rows, (200, None), (201, ""), (202, "a" * 49), (203, "a" * 50), (204, "a" * 300), (205, "ab" * 100), (206, "ba" * 100), (3, "again"), (207, rows[0][1]), (208, rows[0][1]), (208, rows[0][1])]


def test_sorted_buckets_are_in_order():
    rng = np.random.default_rng(1)
    t = rng.integers(97, 99, 3000).astype(np.uint8)
    t[500:900], t[2000:2200] = t[1500:1900], 97
    starts, b = np.arange(2900), t.tobytes()
    order = np.concatenate(list(X.sorted_buckets(t, starts, 200)))
    assert sorted(order.tolist()) == list(range(2900))
    keys = [b[i : i + X.DEPTH] for i in order]
    assert all(x <= y for x, y in zip(keys, keys[1:], strict=False))
    seen = {}
    for i, g in zip(starts, X.equal_windows(t, starts, 50, 200), strict=True):
        assert seen.setdefault(g, b[i : i + 50]) == b[i : i + 50]
    assert len(set(seen.values())) == len(seen)


def test_cover_reaches_every_pair_of_residues():
    assert {(a - b) % X.PERIOD for a in X.COVER for b in X.COVER} == set(range(X.PERIOD))


@pytest.mark.parametrize("hot", [400, 3])
def test_removal_as_by_brute_force(spark, monkeypatch, hot):
    monkeypatch.setattr(S, "HOT", hot)
    rows = cases()
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, block string")
    got = sorted(str(tuple(r)) for r in S.remove_repeats(df).collect())
    assert got == brute(rows)


def test_empty_and_pipeline_form(spark):
    assert S.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    long = "".join(chr(97 + i * i % 26) for i in range(80)) + " ä"
    df = spark.createDataFrame([(1, long, "en", "s", 82), (2, long + "tail", "en", "s", 86)], "doc_id long, text string, lang string, source string, n_chars long")
    out = {r["doc_id"]: r for r in S.deduplicated(df).collect()}
    assert out[1]["text"] == long and out[2]["text"] == "tail" and out[2]["n_chars"] == 4
    assert S.deduplicated(df).columns == df.columns
