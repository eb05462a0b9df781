"""Quality rules for texts, and a verdict for each host from its shrunk failure rate. DataFrame functions only.

A document fails its base rules when it is too short or repeats itself. Failures are counted for each host
(the ``source`` column). A beta prior is fitted to the hosts' rates by moments, every rate is shrunk towards
it, and documents of hosts above a limit are rejected too. Hosts are pre-aggregated before the shuffle; the join
back is an ordinary join, whose large partitions Spark splits.

Edge cases: null or blank text has no words and fails the base rules; documents of a null source are judged by
the base rules alone; repeated rows count as often as they occur; an empty table gives an empty result; extra
columns are ignored by ``quality_signals`` and carried by ``filter_documents``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, need, words, written

SYMBOLS = r"[#*$%&|<>]"
MIN_WORDS = 50
REPEAT_PERCENT = 50
#: A host whose shrunk failure rate is above this loses all its documents.
HOST_LIMIT = 0.8


def repeat_words(w: str, n: str, digest=lambda words_: f"xxhash64({', '.join(words_)})") -> Column:
    """Words inside 3-word windows that occur twice or more in the array column ``w`` of ``n`` words; exact.

    A window's hash and its position share a long: the position takes as many low bits as the text needs, so one sort of
    primitives brings equal windows together. Neighbours with equal hashes are compared word by word; should two of
    them differ, the text's positions are sorted by the words themselves instead.
    """
    word = lambda i: [f"{w}[{i} + {d}]" for d in range(3)]
    same = lambda i, j: " and ".join(f"{x} = {y}" for x, y in zip(word(i), word(j), strict=True))
    before = " ".join(f"when {x} < {y} then -1 when {x} > {y} then 1" for x, y in zip(word("i"), word("j"), strict=True))
    places = f"transform(sequence(0, {n} - 3), i -> cast(i as bigint))"
    hashed = f"sort_array(transform({places}, i -> ({digest(word('cast(i as int)'))} & ~low) | i))"
    by_words = f"array_sort(transform({places}, i -> cast(i as int)), (i, j) -> case {before} else 0 end)"
    at = lambda e: f"cast({e} & low as int)"
    # what a sorted array says: positions of windows equal to a neighbour, and whether equal hashes hide different windows
    alike = f"(k[j] & ~low) = (k[j + 1] & ~low)"
    clash = f"exists(sequence(0, size(k) - 2), j -> {alike} and not ({same(at('k[j]'), at('k[j + 1]'))}))"
    covered = "aggregate(array_sort(p), struct(-3 as last, 0L as sum), (a, x) -> struct(x as last, a.sum + least(3, x - a.last) as sum), a -> a.sum)"
    twins = lambda here, before_, after: f"filter(transform(k, (x, j) -> if((j > 0 and {before_}) or (j + 1 < size(k) and {after}), {here}, -1)), x -> x >= 0)"
    fast = twins(at("x"), f"(k[j - 1] & ~low) = (x & ~low)", f"(k[j + 1] & ~low) = (x & ~low)")
    slow = twins("x", same("k[j - 1]", "x"), same("k[j + 1]", "x"))
    bind = lambda name, value, body: f"transform(array({value}), {name} -> {body})[0]"
    exact = bind("k", by_words, bind("p", slow, covered))
    sure = bind("p", fast, covered)
    counted = bind("low", f"shiftleft(1L, cast(ceil(log2({n})) as int) + 1) - 1", bind("k", hashed, f"if({clash}, {exact}, {sure})"))
    return F.expr(f"case when {n} < 4 then 0L else {counted} end")


def quality_signals(docs: DataFrame, keep=("doc_id", "source")) -> DataFrame:
    """``keep`` columns with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed."""
    docs = docs.select(*[F.col(f"`{c}`") for c in keep], F.col("`text`").alias("text"))
    t = F.coalesce(F.col("text"), F.lit(""))
    d = docs.select(*keep, t.alias("_t"), words(F.col("text")).alias("_w"))
    d = d.withColumn("_n", F.size("_w"))
    lines = F.filter(F.split("_t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    d = d.withColumn("_l", lines)
    d = d.select(
        *keep,
        F.col("_n").cast("long").alias("n_words"),
        F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        F.regexp_count("_t", F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        repeat_words("_w", "_n").cast("long").alias("n_repeat_words"),
    )
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_PERCENT * F.col("n_words"))
    return d.withColumn("base_failed", failed)


def host_verdicts(signals: DataFrame, limit: float = HOST_LIMIT) -> DataFrame:
    """``source, n_docs, n_failed, shrunk_rate, host_failed`` for each host.

    Moments over hosts, weighted alike: mean m and variance v of the raw rates give a strength
    s = m (1 - m) / v - 1, held within [1, 1000]; the shrunk rate is (failed + s m) / (docs + s).
    """
    hosts = cut(signals.where(F.col("source").isNotNull()).groupBy("source").agg(F.count("*").alias("n_docs"), F.count_if("base_failed").alias("n_failed")))
    rate = F.col("n_failed") / F.col("n_docs")
    m, v = hosts.agg(F.avg(rate), F.var_pop(rate)).first()  # two numbers
    m = m or 0.0
    strength = max(1.0, min(1000.0, m * (1 - m) / v - 1)) if v else 1000.0
    hosts = hosts.withColumn("shrunk_rate", (F.col("n_failed") + F.lit(strength * m)) / (F.col("n_docs") + F.lit(strength)))
    return hosts.select("source", "n_docs", "n_failed", "shrunk_rate", (F.col("shrunk_rate") > limit).alias("host_failed"))


def judge_documents(docs: DataFrame, limit: float = HOST_LIMIT) -> DataFrame:
    """Signals and verdict for each document, one row for each input row."""
    signals = cut(quality_signals(docs))
    hosts = cut(host_verdicts(signals, limit)).select(F.col("source").alias("_host"), "host_failed", "shrunk_rate")
    out = signals.join(hosts, F.col("source") == F.col("_host"), "left")
    return out.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (~F.col("base_failed") & ~F.coalesce("host_failed", F.lit(False))).alias("kept"), "shrunk_rate",
    )


def filter_documents(docs: DataFrame, limit: float = HOST_LIMIT) -> DataFrame:
    """The documents whose verdict is to keep them, with all their columns."""
    columns = docs.columns
    s = need(docs, doc_id="long", text="string", lang="string", source="string", n_chars="long")
    flagged = quality_signals(s.withColumn("_all", F.struct(*s.columns)), keep=("source", "_all"))
    flagged = written(flagged.select("source", "base_failed", "_all"), "quality")
    hosts = cut(host_verdicts(flagged.select("source", "base_failed"), limit)).select(F.col("source").alias("_host"), "host_failed")
    kept = flagged.where(~F.col("base_failed")).join(hosts, F.col("source") == F.col("_host"), "left")
    return kept.where(~F.coalesce("host_failed", F.lit(False))).select("_all.*").select(*[c for c in s.columns if c in columns])
