import itertools
import random
import re
from collections import Counter, defaultdict

import numpy as np

from metrictree.llm import weighted_minhash as M


def brute(rows):
    """Groups by every pair of texts that share a shingle."""
    sets = {i: Counter(tuple(w[j : j + 5]) for j in range(len(w) - 4)) for i, t in rows for w in [re.findall(r"[^\x20\x09-\x0D]+", t or "")]}
    text = {i: t or "" for i, t in rows}
    first = {}
    for i in sorted(text):
        first.setdefault(text[i], i)
    holders = defaultdict(list)
    for i in first.values():
        for k in sets[i]:
            holders[k].append(i)
    n = len(first)
    idf = {k: 1 + np.log((1 + n) / (1 + len(v))) for k, v in holders.items()}
    root = {i: first[t] for i, t in text.items()}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    met = set()
    for v in holders.values():
        met.update(itertools.combinations(v, 2))
    for a, b in met:
        x, y = sets[a], sets[b]
        for weight in (idf, defaultdict(lambda: 1)):
            low = sum(min(x[k], y[k]) * weight[k] for k in x if k in y)
            total = sum(v * weight[k] for k, v in x.items()) + sum(v * weight[k] for k, v in y.items()) - low
            if low / total >= 0.8:
                p, q = sorted((find(a), find(b)))
                root[q] = p
    return {i: find(i) for i in root}


def corpus():
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(4))
    rows = []
    for i in range(60):
        base = [word() for _ in range(rng.randint(3, 120))]
        rows.append((4 * i, " ".join(base)))
        if i % 2:
            copy = list(base)
            for _ in range(max(1, len(copy) // 60)):
                copy[rng.randrange(len(copy))] = word()
            rows.append((4 * i + 1, "\t".join(copy)))
        if i % 5 == 0:
            rows.append((4 * i + 2, " ".join(base)))
    return [*rows, (900, None), (901, ""), (902, " "), (903, "one two"), (904, "one two")]


def test_groups_as_by_brute_force(spark):
    rows = corpus()
    df = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, node int")
    got = {r["doc_id"]: r["group_id"] for r in M.near_duplicates(df).collect()}
    assert got == brute(rows)


def test_unlinked_rest_is_compared_in_cells(spark, monkeypatch):
    monkeypatch.setattr(M, "HUB_ROUNDS", 1)
    monkeypatch.setattr(M, "CHUNK", 2)
    base = [f"w{i}" for i in range(100)]
    rows = [(i, " ".join([*base[:60], *[f"x{i}-{j}" for j in range(4)], *base[60:]])) for i in range(12)] + [(50 + i, " ".join(base + [f"y{i}-{j}" for j in range(200)])) for i in range(6)]
    got = {r["doc_id"]: r["group_id"] for r in M.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute(rows)


def test_cell_similarities_agree_with_pairs():
    rng = np.random.default_rng(2)
    table = rng.random(1 << M.IDF_BITS).astype(np.float32) + 1
    pool = M.mix64(np.arange(1, 40, dtype=np.uint64))
    sets = [(np.sort(rng.choice(pool, 12, replace=False)), rng.integers(1, 4, 12)) for _ in range(8)]
    got = M.cell_similarities(sets[:3], sets[3:], table)
    for i in range(3):
        for j in range(5):
            assert abs(got[i, j] - M.similarities(sets[i], sets[3 + j], table)) < 1e-6


def test_samples_agree_as_often_as_sets_are_similar():
    shared, own = M.mix64(np.arange(1, 81, dtype=np.uint64)), M.mix64(np.arange(100, 120, dtype=np.uint64))
    a, b = np.sort(shared), np.sort(np.concatenate([shared[:70], own]))
    doc = np.concatenate([np.zeros(len(a), np.int64), np.ones(len(b), np.int64)])
    _, s = M.samples(doc, np.concatenate([a, b]), np.ones(len(a) + len(b)), 600)
    assert abs((s[:, 0] == s[:, 1]).mean() - 70 / 100) < 0.07


def test_empty_and_repeated_rows(spark):
    assert M.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    rows = [(1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (2, "a b c d e f")]
    got = sorted(((r["doc_id"] or 0, r["kept"]) for r in M.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()))
    assert got == [(0, True), (1, True), (1, True), (2, False)]


def test_texts_under_one_id(spark):
    word = lambda i: " ".join(f"{i}-{j}" for j in range(60))
    rows = [(3, word(1)), (5, word(1)), (5, word(2)), (6, word(2)), (7, word(3)), (7, word(3) + " x"), (8, word(3) + " x y")]
    df = spark.createDataFrame([(*r, "en", "s", 1) for r in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = sorted((r["doc_id"], r["text"]) for r in M.deduplicated(df).collect())
    assert got[:2] == [(3, word(1)), (5, word(2))] and len(got) == 3 and got[2][0] == 7
    groups = sorted((r["doc_id"], r["group_id"]) for r in M.near_duplicates(df).collect())
    assert groups == [(3, 3), (5, 3), (5, 5), (6, 5), (7, 7), (7, 7), (8, 7)]


def pairs_of(groups):
    by = defaultdict(list)
    for i, g in groups.items():
        by[g].append(i)
    return {(g, i) for g, v in by.items() for i in v if i != g}


def test_recall_on_the_given_documents(spark, small):
    docs = spark.read.parquet(f"{small.replace('0.001', '0.01')}/documents.parquet")
    want = brute([(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()])
    got = {r["doc_id"]: r["group_id"] for r in M.near_duplicates(docs).collect()}
    assert len(pairs_of(want) & pairs_of(got)) >= 0.97 * len(pairs_of(want)) > 50 and not pairs_of(got) - pairs_of(want)


def test_large_group_of_near_copies_stays_whole(spark):
    """A third of all rows: 300 copies with one word in eighty replaced, among unlike texts."""
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    base = [word() for _ in range(150)]
    rows = [(i, " ".join(w if rng.random() > 0.012 else word() for w in base)) for i in range(300)]
    rows += [(1000 + i, " ".join(word() for _ in range(150))) for i in range(600)]
    got = {r["doc_id"]: r["group_id"] for r in M.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = brute(rows)
    assert len(pairs_of(want)) > 250 and len(pairs_of(want) & pairs_of(got)) >= 0.97 * len(pairs_of(want)) and not pairs_of(got) - pairs_of(want)
