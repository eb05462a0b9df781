"""URL filter: prefix rules, and exact membership in a list of hosts by a cascade of Bloom filters.

Level 0 encodes the listed keys of the corpus. Level 1 encodes the unlisted keys that level 0 wrongly
accepts, level 2 the listed keys that level 1 wrongly accepts, and so on over the corpus's complete set of
keys until a level accepts nothing wrongly. A key of that set is listed if the first level that rejects it
is an odd one, which is exact; no join is needed to apply it.

Edge cases: a null url, or one without ``://``, has an empty host and path, no rule and is allowed; keys of
repeated rows count once, on either side; null entries of the list are ignored, and an empty list blocks nothing; an empty table gives
an empty result; extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import U, cut, flat_bytes, mix64, need

#: Fixed values: (action, host with path).
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
#: Terms of ``term_list``.
TERMS = ("ads", "adult", "bets", "casino", "pills", "poker", "porn", "spam", "xxx")
#: A cascade of more bytes is not broadcast but applied shard by shard.
BROADCAST_BYTES = 64 << 20
CHUNK_BITS = 1 << 16


def host_path(url: Column) -> tuple[Column, Column]:
    """Host with A-Z lower-cased, and path up to ``?`` or ``#``; both empty without ``://``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, url.substr(at + 3, F.length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = _lower(F.regexp_extract(rest, r"^([^/?#]*)", 1))
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return host, path


def _lower(text: Column) -> Column:
    upper = "".join(chr(c) for c in range(65, 91))
    return F.translate(text, upper, upper.lower())


def rule_column(host: Column, path: Column, rules: Sequence[tuple[str, str]]) -> tuple[Column, Column]:
    """The longest fitting rule and its action; both null if none fits."""
    rule, action = F.lit(None).cast("string"), F.lit(None).cast("string")
    for act, text in sorted(rules, key=lambda r: len(r[1])):  # the longest is tried first
        name, _, tail = text.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith("/" + tail)
        rule, action = F.when(fits, text).otherwise(rule), F.when(fits, act).otherwise(action)
    return rule, action


@dataclass(frozen=True)
class Level:
    bits: np.ndarray
    m: int
    k: int
    seed: int


def _keys(column) -> np.ndarray:
    """Two 64-bit hashes for each string: (n, 2)."""
    data, off = flat_bytes(column)
    n = len(off) - 1
    out = np.empty((n, 2), U)
    size = (off[1:] - off[:-1]).astype(U)
    # polynomial over bytes by prefix sums modulo 2**64, once for each of two odd bases
    for j, base in enumerate((0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)):
        powers = np.cumprod(np.full(int(size.max(initial=U(0))) + 1, base, U))
        at = np.arange(len(data)) - np.repeat(off[:-1], size.astype(np.int64))
        terms = mix64(data.astype(U) + U(1 + 977 * j)) * powers[at]
        total = np.concatenate([[U(0)], np.cumsum(terms, dtype=U)])
        out[:, j] = mix64(total[off[1:]] - total[off[:-1]] + size * U(0xD6E8FEB86659FD93))
    return out


def _spots(keys: np.ndarray, level_m: int, k: int, seed: int) -> np.ndarray:
    step = mix64(keys[:, 1] + U(seed)) | U(1)
    first = mix64(keys[:, 0] ^ U((seed * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF))
    return (first[:, None] + step[:, None] * np.arange(k, dtype=U)[None, :]) % U(level_m)


def contains(level: Level, keys: np.ndarray) -> np.ndarray:
    if not level.m:
        return np.zeros(len(keys), bool)
    spots = _spots(keys, level.m, level.k, level.seed)
    return ((level.bits[spots >> U(3)] >> (spots & U(7)).astype(np.uint8)) & 1).all(axis=1)


def member(levels: Sequence[Level], keys: np.ndarray) -> np.ndarray:
    """True where the first level that rejects the key is an odd one."""
    at = np.full(len(keys), len(levels))
    open_ = np.arange(len(keys))
    for i, level in enumerate(levels):
        inside = contains(level, keys[open_])
        at[open_[~inside]] = i
        open_ = open_[inside]
    return at % 2 == 1


def _size(n: int, rate: float) -> tuple[int, int]:
    if not n:
        return 0, 0
    m = max(64, math.ceil(n * -math.log(rate) / math.log(2) ** 2))
    return m, max(1, round(m / n * math.log(2)))


def build_cascade(keys: DataFrame, rate: float = 0.05, max_levels: int = 64) -> list[Level]:
    """keys: ``key string, listed boolean, shard int`` without repeats. Bits are set on the executors."""
    spark = keys.sparkSession
    levels: list[Level] = []
    # rows that are still of interest: those of the side to encode, and those of the other side, to test
    left = keys.select("key", "listed")
    side = True
    while True:
        n, others = left.agg(F.count_if(F.col("listed") == F.lit(side)), F.count_if(F.col("listed") != F.lit(side))).first()
        if not n:
            return levels
        if len(levels) == max_levels:
            raise RuntimeError("keys that hash alike twice")
        m, k = _size(n, rate if levels else max(rate / 4, 0.01))
        seed = len(levels) + 1

        def spots(batches: Iterator[pa.RecordBatch], m=m, k=k, seed=seed) -> Iterator[pa.RecordBatch]:
            for b in batches:
                s = np.unique(_spots(_keys(b.column(0)), m, k, seed).ravel()).astype(np.int64)
                chunk, bit = s // CHUNK_BITS, s % CHUNK_BITS
                for c in np.unique(chunk):
                    bits = np.zeros(CHUNK_BITS // 8, np.uint8)
                    x = bit[chunk == c]
                    np.bitwise_or.at(bits, x >> 3, np.left_shift(1, x & 7).astype(np.uint8))
                    yield pa.RecordBatch.from_pydict({"chunk": pa.array([c], pa.int64()), "bits": pa.array([bits.tobytes()], pa.binary())})

        def united(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
            bits = np.zeros(CHUNK_BITS // 8, np.uint8)
            for x in group.column("bits"):
                bits |= np.frombuffer(x.as_buffer(), np.uint8)
            return pa.table({"chunk": pa.array([key[0].as_py()], pa.int64()), "bits": pa.array([bits.tobytes()], pa.binary())})

        rows = left.where(F.col("listed") == F.lit(side)).select("key").mapInArrow(spots, "chunk long, bits binary").groupBy("chunk").applyInArrow(united, "chunk long, bits binary").collect()
        whole = np.zeros((m + CHUNK_BITS - 1) // CHUNK_BITS * (CHUNK_BITS // 8), np.uint8)
        for r in rows:
            whole[r["chunk"] * (CHUNK_BITS // 8) : (r["chunk"] + 1) * (CHUNK_BITS // 8)] = np.frombuffer(r["bits"], np.uint8)
        level = Level(whole, m, k, seed)
        levels.append(level)
        if not others:
            return levels
        sent = spark.sparkContext.broadcast(level)

        def wrong(batches: Iterator[pa.RecordBatch], side=side, sent=sent) -> Iterator[pa.RecordBatch]:
            for b in batches:
                own = np.asarray(b.column(1)) == side
                yield b.filter(pa.array(own | contains(sent.value, _keys(b.column(0)))))

        left = cut(left.mapInArrow(wrong, "key string, listed boolean"))
        side = not side


def term_list(pages: DataFrame, terms: Sequence[str] = TERMS) -> DataFrame:
    """A list for corpora that come without one: ``host`` of the pages that have one of the terms in a label."""
    host = host_path(F.col("`url`"))[0].alias("host")
    return pages.select(host).distinct().where(F.col("host").rlike(r"(^|[.-])(" + "|".join(terms) + r")([.-]|$)"))


def universe_of(base: DataFrame, listed: DataFrame) -> DataFrame:
    """``key, listed``: every different host of the corpus, and whether the list has it. Entries are trimmed and lower-cased."""
    entry = _lower(F.trim(F.col("`host`").cast("string"))).alias("_k")
    entries = listed.select(entry).where("_k is not null").distinct()
    keys = base.select(F.col("host").alias("key")).distinct()
    return keys.join(entries.withColumn("_l", F.lit(True)), F.col("key") == F.col("_k"), "left").select("key", F.col("_l").isNotNull().alias("listed"))


def filter_urls(pages: DataFrame, listed: DataFrame, rules=RULES, rate: float = 0.05) -> DataFrame:
    """``page_id, host, path, rule, verdict, listed`` for each row.

    ``listed`` has a column ``host`` and any number of rows; only its hosts that occur in the corpus take room. The
    cascade has a few bytes for each of them; its size is computed before anything is built, and above BROADCAST_BYTES the keys
    and the rows are dealt into shards by hash of the host, each with a cascade of its own, applied one after the other.
    """
    spark = pages.sparkSession
    base = need(pages, page_id="long", url="string")
    host, path = host_path(F.col("url"))
    base = base.select("page_id", host.alias("host"), path.alias("path"))
    universe = cut(universe_of(base, listed))
    n = universe.where("listed").count()
    shards = max(1, math.ceil(n * 3 / BROADCAST_BYTES))  # at most 3 bytes a key over all levels at the default rate
    rule, action = rule_column(F.col("host"), F.col("path"), rules)
    out = base.withColumn("rule", rule).withColumn("action", action)
    flagged = None
    for s in range(shards):
        own = F.pmod(F.xxhash64("key"), F.lit(shards)) == s
        levels = build_cascade(universe.where(own) if shards > 1 else universe, rate)
        sent = spark.sparkContext.broadcast(levels)

        def test(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            for b in batches:
                hosts = b.column("host").dictionary_encode()
                hit = member(sent.value, _keys(hosts.dictionary))[np.asarray(hosts.indices)] if b.num_rows else np.zeros(0, bool)
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array(hit)], [*b.schema.names, "listed"])

        part = out.where(F.pmod(F.xxhash64("host"), F.lit(shards)) == s) if shards > 1 else out
        part = part.mapInArrow(test, "page_id long, host string, path string, rule string, action string, listed boolean")
        flagged = part if flagged is None else flagged.unionByName(part)
    verdict = F.coalesce("action", F.when(F.col("listed"), "block").otherwise("allow"))
    return flagged.select("page_id", "host", "path", "rule", verdict.alias("verdict"), "listed")
