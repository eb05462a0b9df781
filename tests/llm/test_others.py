import math
import random
from pathlib import Path

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from metrictree.llm import cap_filters as C
from metrictree.llm import html_lstm as H
from metrictree.llm import language_id as L
from metrictree.llm import mixing as X
from metrictree.llm import quality_rules as Q
from metrictree.llm import queries, url_cascade
from metrictree.llm.graph import components, local_roots


def oracle(name, **tables):
    c = duckdb.connect()
    for k, rows in tables.items():
        c.register(k, rows)
    return c.execute(queries.ORACLE[name]).df()


def same(got, want):
    cols = sorted(want.columns)
    clean = lambda d: sorted(str(tuple(None if x != x else x for x in r)) for r in d[cols].astype(object).itertuples(index=False))
    assert sorted(got.columns) == cols and clean(got) == clean(want)


TEXTS = [None, "", "  \n ", "one two three " * 40, "a b c a b c", "x\nx\n\nx\n y", "#*$ %&|<> " * 30, "w" * 500, " ".join(f"w{i}" for i in range(200)), "tab\tvt\x0bff\x0ccr\r end", "ä ö ü " * 30]


def test_quality_rules_equal_sql(spark):
    rows = [(i, t, s) for i, (t, s) in enumerate((t, s) for t in TEXTS for s in ("a", "b", None))] + [(900 + i, " ".join(f"v{i}-{j}" for j in range(80)), "good") for i in range(30)]
    df = spark.createDataFrame([(*r, 1, "z") for r in rows], "doc_id long, text string, source string, _n int, kept string")
    got = Q.judge_documents(df).drop("shrunk_rate").toPandas()
    same(got, oracle("op2_quality_rules", documents=df.toPandas()))
    kept = Q.filter_documents(df.select("doc_id", "text", "source", F.lit("en").alias("lang"), F.lit(1).cast("long").alias("n_chars")))
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(got[got["kept"]]["doc_id"])
    assert Q.judge_documents(df.limit(0)).count() == 0


def test_repeated_windows_of_long_texts(spark):
    """Truncated hashes clash in a text of three million words; counts stay exact."""
    n = 3_000_000
    plain = " ".join(f"{i:x}" for i in range(n))
    planted = plain + " 1 2 3 4 5 q 1 2 3 r 5 6 7 8"
    rows = spark.createDataFrame([(1, plain, "a"), (2, planted, "a")], "doc_id long, text string, source string")
    got = {r["doc_id"]: (r["n_words"], r["n_repeat_words"]) for r in Q.quality_signals(rows).collect()}
    # 1-5, 1-3 and 5-8 at the end, 1-5 and 5-8 at the start (they overlap in 5)
    assert got == {1: (n, 0), 2: (n + 14, 5 + 3 + 4 + 8)}


def test_clashing_hashes_fall_back_to_words(spark):
    """The same expression with a hash of two values only: neighbours clash all the time."""
    rng = random.Random(4)
    rows = [(i, " ".join(rng.choice("abc") for _ in range(rng.randrange(60)))) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("_w", F.split("text", " ")).withColumn("_n", F.size("_w"))
    weak = Q.repeat_words("_w", "_n", digest=lambda words_: f"xxhash64({words_[0]})")
    for r, sure, forced in df.select("text", Q.repeat_words("_w", "_n"), weak).collect():
        w = r.split(" ")
        grams = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        twice = {i + d for i, g in enumerate(grams) if grams.count(g) > 1 for d in range(3)}
        assert sure == forced == len(twice)


def test_a_bad_host_loses_its_documents(spark):
    fine = [(i, " ".join(f"v{i}-{j}" for j in range(80)), f"h{i % 5}") for i in range(100)]
    bad = [(1000 + i, "short", "spam") for i in range(200)] + [(2000, fine[0][1] + " more", "spam")]
    out = {r["doc_id"]: r["kept"] for r in Q.judge_documents(spark.createDataFrame(fine + bad, "doc_id long, text string, source string")).collect()}
    assert not out[2000] and all(out[i] for i in range(100))


URLS = ["http://a.net/x", "http://x.example.net/en/1", "https://example.net/en/", "https://example.com/de/?q", "https://EXAMPLE.com/DE/", "ftp://a.org/fr/1#z", "a.org/fr/", None, "", "http://", "http://net/", "http://x.net?y/", "https://free-bets.example.com/en/1", "http://casino.net/", "http://b.org/", "x://y://z/", "http://sub.spam.org/p"]


def test_urls_equal_sql(spark):
    df = spark.createDataFrame([(i, u, "h") for i, u in enumerate(URLS * 2)], "page_id long, url string, host string")
    got = url_cascade.filter_urls(df, url_cascade.term_list(df))
    same(got.drop("listed").toPandas(), oracle("op8_url_filter", pages=df.toPandas()))
    assert url_cascade.filter_urls(df.limit(0), url_cascade.term_list(df)).count() == 0


@pytest.mark.parametrize("room", [64 << 20, 1000])
def test_any_list_of_hosts(spark, monkeypatch, room):
    """20,000 hosts, 5,000 of them on a list of 40,001 rows; with little room, by shards."""
    monkeypatch.setattr(url_cascade, "BROADCAST_BYTES", room * 3)
    pages = spark.range(40_000).select(F.col("id").alias("page_id"), F.concat(F.lit("http://Host"), F.col("id") % 20_000, F.lit(".test/x")).alias("url"), F.lit("z").alias("listed"))
    listed = spark.range(40_000).select(F.concat(F.lit(" host"), F.col("id") % 20_000 * 4, F.lit(".TEST")).alias("host"), F.lit(1).alias("key")).unionByName(spark.createDataFrame([(None, 1)], "host string, key int"))
    got = url_cascade.filter_urls(pages, listed).select("page_id", "verdict", "listed").toPandas()
    assert len(got) == 40_000 and (got.listed == (got.page_id % 20_000 % 4 == 0)).all() and (got.listed == (got.verdict == "block")).all()
    assert url_cascade.filter_urls(pages, listed.limit(0)).where("listed").count() == 0


def test_cascade_is_exact_over_its_universe(spark):
    keys = spark.range(3000).select(F.concat(F.lit("host-"), "id").alias("key"), (F.col("id") % 3 == 0).alias("listed"))
    levels = url_cascade.build_cascade(keys, rate=0.3)
    import pyarrow as pa

    rows = keys.toPandas()
    assert (url_cascade.member(levels, url_cascade._keys(pa.array(rows["key"]))) == rows["listed"].to_numpy()).all() and len(levels) > 2


def test_cascade_of_a_million_keys(spark):
    keys = spark.range(1_200_000).select(F.concat(F.lit("h"), F.md5(F.col("id").cast("string"))).alias("key"), (F.col("id") % 4 == 0).alias("listed"))
    levels = url_cascade.build_cascade(keys)
    assert len(levels) >= 3 and sum(len(x.bits) for x in levels) < 300_000 * 3
    table = keys.toArrow()
    assert (url_cascade.member(levels, url_cascade._keys(table.column("key"))) == np.asarray(table.column("listed"))).all()


def test_vectors_near_the_limit(spark):
    """Partners at cosine 0.90 to 0.92, among vectors that the filters have to thin out: 0.95 of the links or more."""
    rng = np.random.default_rng(8)
    x = rng.standard_normal((3000, 48))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    z = rng.standard_normal((3000, 48))
    z -= (z * x).sum(axis=1, keepdims=True) * x
    z /= np.linalg.norm(z, axis=1, keepdims=True)
    c = rng.uniform(0.9, 0.92, (3000, 1))
    both = np.concatenate([x, c * x + np.sqrt(1 - c * c) * z])
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(both)], "vec_id long, embedding array<double>")
    unit = both / np.linalg.norm(both, axis=1, keepdims=True)
    want = (unit @ unit.T >= 0.9).sum(axis=1) - 1
    got = np.array([r["n_links"] for r in sorted(C.link_vectors(rows).collect(), key=lambda r: r["vec_id"])])
    assert C.code_shape(6000, 48) is not None and (got <= want).all() and got.sum() >= 0.95 * want.sum() > 5000


def test_vectors_as_by_brute_force(spark):
    rng = np.random.default_rng(4)
    x = rng.standard_normal((400, 32))
    x[300:] = x[:100] + rng.standard_normal((100, 32)) * 0.25
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(500, x[0].tolist()), (501, (3 * x[1]).tolist()), (502, None), (503, [0.0] * 32), (504, [float("nan")] * 32), (505, []), (506, [None] * 32), (507, [1.0, 2.0])]
    df = spark.createDataFrame([(*r, 1) for r in rows], "vec_id long, embedding array<double>, digest int")
    good = [(i, np.array(v)) for i, v in rows if v and None not in v and np.isfinite(v).all() and np.any(v)]
    links = {i: {j for j, w in good if j != i and len(w) == len(v) and v @ w / np.linalg.norm(v) / np.linalg.norm(w) >= 0.9} for i, v in good}
    got = {r["vec_id"]: r for r in C.link_vectors(df).collect()}
    assert {i: got[i]["n_links"] for i, _ in rows} == {i: len(links.get(i, ())) for i, _ in rows}
    for i, near in links.items():
        assert all(got[j]["component_id"] == got[i]["component_id"] for j in near)
    assert all(r["kept"] == (i == r["component_id"]) for i, r in got.items())
    assert C.link_vectors(df.limit(0)).count() == 0


def test_large_filters_are_compared_in_chunks(spark, monkeypatch):
    monkeypatch.setattr(C, "CHUNK", 8)
    rng = np.random.default_rng(4)
    x = rng.standard_normal(16) + rng.standard_normal((60, 16)) * 0.1
    got = C.link_vectors(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")).collect()
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    want = (u @ u.T >= 0.9).sum(axis=1) - 1
    assert [r["n_links"] for r in sorted(got, key=lambda r: r["vec_id"])] == want.tolist()


@pytest.mark.parametrize("dim,n", [(64, 51_282), (64, 1_000_000), (64, 3_000_000), (8, 1_000_000)])
def test_vectors_at_the_limit_share_filters_at_every_size(dim, n):
    rng = np.random.default_rng(3)
    x, z = rng.standard_normal((2, 300, dim))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    z -= (z * x).sum(axis=1, keepdims=True) * x
    y = 0.9 * x + math.sqrt(1 - 0.81) * z / np.linalg.norm(z, axis=1, keepdims=True)
    shape = C.code_shape(n, dim)
    codes = [C.codewords(dim, *shape[1:], seed) for seed in range(C.CODES)]
    one, two = ({(int(r), int(k)) for r, k in zip(*C.filters_of(v, codes, shape), strict=True)} for v in (x, y))
    rows = [r for r, _ in one & two]
    assert len(rows) / 300 > 0.8 * C.SHARED and len(set(rows)) / 300 > 0.96


@pytest.mark.parametrize("dim", [1, 2, 3, 6])
def test_vectors_of_few_dimensions_are_compared_completely(spark, monkeypatch, dim):
    monkeypatch.setattr(C, "CHUNK", 256)
    x = np.random.default_rng(dim).standard_normal((600, dim))
    got = C.link_vectors(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")).collect()
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    assert [r["n_links"] for r in sorted(got, key=lambda r: r["vec_id"])] == ((u @ u.T >= 0.9).sum(axis=1) - 1).tolist()


def test_components(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(400 + i, 401 + i) for i in range(40)]
    roots = local_roots(500, np.array([a for a, _ in edges]), np.array([b for _, b in edges]))
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: int(roots[i]) for a, b in edges if a != b for i in (a, b)}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_languages(spark, small):
    docs = spark.read.parquet(f"{small.replace('0.001', '0.01')}/documents.parquet")
    out = L.identify_languages(docs).join(docs.select("doc_id", "lang"), "doc_id").toPandas()
    assert (out[out.held_out].lang_pred == out[out.held_out].lang).mean() > 0.97 and out.score.between(0, 1).all()
    odd = spark.createDataFrame([(1, None, "en", "a"), (2, "123 !!", "en", "a"), (3, "ab", None, "a")], "doc_id long, text string, lang string, grams string")
    assert sorted(r["lang_pred"] for r in L.identify_languages(odd).collect()) == ["und"] * 3
    assert L.identify_languages(docs.limit(0)).count() == 0


def test_pages():
    rng = random.Random(99)
    test = [H.invented_page(rng) for _ in range(300)]
    found = H.label_pages([H.blocks(h) for h, _ in test], H.trained())
    assert np.mean(np.concatenate([f == np.array(y, bool) for f, (_, y) in zip(found, test, strict=True)])) > 0.96


def test_pages_that_no_generator_made():
    """Pages in the manner of blogs, wikis, news sites, shops of the nineties and others; the blocks of main text begin with a mark."""
    files = sorted((Path(__file__).parent / "pages").glob("*.html"))
    hit = wrong = lost = 0
    for f in files:
        page = f.read_text()
        want = [t.startswith("§") for t, _, _ in H.blocks(page)]
        got = H.label_pages([H.blocks(page.replace("§", ""))], H.trained())[0].tolist()
        hit += sum(g and w for g, w in zip(got, want, strict=True))
        wrong += sum(g and not w for g, w in zip(got, want, strict=True))
        lost += sum(w and not g for g, w in zip(got, want, strict=True))
        if f.stem == "blog_hentry":
            assert got == want
    assert len(files) >= 20 and 2 * hit / (2 * hit + wrong + lost) >= 0.9


def test_very_long_and_repeated_pages(spark):
    page = "<nav><a href=1>Home</a></nav><article><h1>Title</h1>" + "".join(f"<p>{'word ' * 40}{i}.</p>" for i in range(6000)) + "</article><footer>Copyright</footer>"
    out = H.extract_text(spark.createDataFrame([(1, "u", page), (1, "u", page), (2, None, "<p>" * 5000 + "deep")], "page_id long, url string, html string")).collect()
    texts = [r["text"] for r in out if r["page_id"] == 1]
    assert texts[0] == texts[1] and len(texts[0].split("\n")) > 5900


def test_page_query(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    for r in H.extract_text(pages).join(pages.select("page_id", "html"), "page_id").collect():
        blocks = H.blocks(r["html"])
        assert r["text"] == "\n".join(t for t, path, _ in blocks if any(x[0] == "article" for x in path)) and r["n_chars"] == len(r["text"])
    odd = spark.createDataFrame([(1, "u", None, 0), (2, "u", "", 0), (3, None, "<p", 0), (4, "u", "<script>x", 0)], "page_id long, url string, html string, text int")
    assert all(r["text"] == "" for r in H.extract_text(odd).collect())
    assert H.extract_text(pages.limit(0)).count() == 0


def test_formulas_listings_and_fallbacks_stay():
    page = """<article><p>Let <math><mi>x</mi><mo>+</mo><mspace/><mn>1</mn></math> be odd.</p><xmp>if (a < b) <b>&amp;</b></xmp>
<svg viewBox='0'><path d='M0'/><text>Axis</text></svg><object data='f.swf'><p>Fallback</p></object><noscript>Plain</noscript><p>End</p></article><script>no()</script><style>p{}</style>"""
    got = H.blocks(page)
    assert [t for t, _, _ in got] == ["Let x+1 be odd.", "if (a < b) <b>&amp;</b>", "Axis", "Fallback", "Plain", "End"]
    assert all(path[0][0] == "article" for _, path, _ in got) and [x[0] for x in got[-1][1]] == ["article", "p"]
    assert [t for t, _, _ in H.blocks("<p>a</p><math><mi>y<p>rest of the page</p>")] == ["a", "y", "rest of the page"]


def test_lstm_gradients():
    rng = np.random.default_rng(0)
    x, mask = rng.standard_normal((3, 5, H.WIDTH)), np.array([[1, 1, 1, 1, 1], [1, 1, 1, 0, 0], [1, 0, 0, 0, 0]], bool)
    y = (rng.random((3, 5)) > 0.5) * mask
    w = {"out": rng.standard_normal((2 * H.HIDDEN, 1)), "bias": np.zeros(1)}
    for s in "fr":
        w |= {f"x{s}": rng.standard_normal((H.WIDTH, 4 * H.HIDDEN)) * 0.1, f"h{s}": rng.standard_normal((H.HIDDEN, 4 * H.HIDDEN)) * 0.1, f"b{s}": rng.standard_normal(4 * H.HIDDEN) * 0.1}

    def loss():
        p = H.probabilities(x, mask, w)
        return -((y * np.log(p) + (1 - y) * np.log(1 - p)) * mask).sum() / mask.sum()

    grad = H._step(x, mask, y, w)
    for k in w:
        i = tuple(rng.integers(0, n) for n in w[k].shape)
        w[k][i] += 1e-5
        up = loss()
        w[k][i] -= 2e-5
        down = loss()
        w[k][i] += 1e-5
        assert abs((up - down) / 2e-5 - grad[k][i]) < 1e-6


def mixture(spark):
    rows = [(i, f"s{0 if i % 3 else i % 12}", 10 + i % 7) for i in range(3000)] + [(4000, None, 5), (4001, "empty", 0)]
    return spark.createDataFrame(rows, "doc_id long, source string, n_tokens long")


@pytest.mark.parametrize("options", [{"entropy_share": 0.95, "repeats": None}, {"entropy_share": None, "repeats": 1.5}, {"budget": 100_000, "repeats": 4.0}])
def test_mixing(spark, options):
    sources, plan = X.mix_plan(mixture(spark), **options)
    s = sources.toPandas()
    total = s.n_tokens.sum()
    budget = options.get("budget", total)
    assert abs(s.weight.sum() - 1) < 1e-9 and abs(s.quota.sum() - budget) < len(s)
    a = s.exponent.iloc[0]
    p = (s.n_tokens[s.n_tokens > 0] / total) ** a
    assert np.allclose(s.weight[s.n_tokens > 0], p / p.sum())
    if options.get("entropy_share") and options.get("repeats") is None:
        w = s.weight[s.weight > 0]
        target = 0.95 * math.log(len(w))
        assert -1e-6 <= -(w * np.log(w)).sum() - target < 0.01 or a == 0
    rows = plan.toPandas()
    made = rows.groupby("source", dropna=False).n_tokens.sum().reset_index()
    both = s.merge(made, on="source", suffixes=("", "_made"))
    assert len(both) == len(s.query("quota > 0 or n_tokens == 0")) and (both.n_tokens_made <= both.quota).all() and (both.quota - both.n_tokens_made < 20).all()
    whole = rows.merge(s[["source", "epochs", "n_docs"]], on="source").query("`pass` < epochs")
    assert (whole.groupby(["source", "pass"], dropna=False).doc_id.nunique().reset_index().merge(s, on="source").eval("doc_id == n_docs")).all()
    for _, part in rows.groupby("source", dropna=False):  # nothing overlaps, and a pass ends before the next one
        part = part[part.n_tokens > 0].sort_values("position")
        assert (part.position.to_numpy()[1:] >= (part.position + part.n_tokens).to_numpy()[:-1]).all() and part["pass"].is_monotonic_increasing
        for _, one in part.groupby("pass"):
            assert one.block_order.is_monotonic_increasing
    orders = rows[rows.source == "s0"].drop_duplicates(["pass", "block"]).sort_values("position").groupby("pass").block.apply(list)
    assert len(orders) < 2 or orders.iloc[0] != orders.iloc[1]
    assert X.mix_plan(mixture(spark).limit(0))[1].count() == 0


def test_mixing_equals_sql(spark, tmp_path):
    text = lambda n: " ".join(["w"] * n)
    rows = [(i, text(10 + i % 7), f"s{0 if i % 3 else i % 12}") for i in range(3000)] + [(4000, None, None), (4001, "", "empty"), (None, text(5), "s9"), (7, text(17), "s0"), (4002, "x", None)]
    df = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, source string, pass int")
    got = X.mix_documents(df)[1].toArrow().to_pylist()
    want = duckdb.connect().register("documents", df.toArrow()).execute(queries.ORACLE["op7_mixing"]).to_arrow_table().to_pylist()
    key = lambda r: tuple(str(r[c]) for c in sorted(r) if c != "progress")
    got, want = sorted(got, key=key), sorted(want, key=key)
    assert [key(r) for r in got] == [key(r) for r in want] and np.allclose([r["progress"] for r in got], [r["progress"] for r in want])


def test_mixture_is_written_in_its_order(spark, tmp_path):
    rows = [(i, " ".join(["w"] * (5 + i % 9)), "en", f"s{i % 4 if i % 5 else 0}", 9) for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    X.write_mixture(docs, f"{tmp_path}/mix")
    files = sorted((tmp_path / "mix").glob("part-*"))
    import pandas as pd

    got = pd.concat([pd.read_parquet(f) for f in files])
    assert got.progress.is_monotonic_increasing and len(got) == X.mix_documents(docs)[1].count()
    # every prefix has about the weights
    weight = X.mix_documents(docs)[0].toPandas().set_index("source").weight
    half = got.iloc[: len(got) // 2]
    share = half.text.str.split().str.len().groupby(half.source).sum()
    assert (abs(share / share.sum() - weight) < 0.05).all()


def test_first_shared_filters_equal_those_of_all_lists():
    """As the lists compared entry by entry, without an array of all pairs' lists."""
    rng = np.random.default_rng(6)
    for n, width, kinds in ((40, 12, 60), (700, 30, 20_000), (300, 3, 5)):
        x = np.repeat(rng.standard_normal((n // 10, 8)), 10, axis=0) + 0.05 * rng.standard_normal((n, 8))
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        lists = np.sort(rng.integers(0, kinds, (n, width)), axis=1)
        lists[rng.random((n, width)) < 0.2] = -1
        f = kinds // 2
        lists[:, -1] = f
        one, two = (np.arange(n), np.ones(n), x, lists), (np.arange(n // 2), np.ones(n // 2), x[: n // 2], lists[: n // 2])
        for right, same_ in ((one, True), (two, False)):
            a, b, first = C._links(one, right, f, 0.9, same_)
            assert len(a)
            for i, j, got in zip(a, b, first, strict=True):
                early = set(one[3][i].tolist()) & set(right[3][j].tolist())
                assert got == (not any(0 <= e < f for e in early))
