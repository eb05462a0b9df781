"""Mixing sources to target weights: temperature, bisection, and budgeted block permutations. DataFrame functions only.

Token shares of the sources are raised to an exponent a in [0, 1] and normalised. The exponent is the largest that
meets a target (an entropy at least, or a number of repetitions at most), found by bisection: the sources' sums go into
a job that scores the 31 midpoints of five halvings at once. A source's weight times the budget is its quota of tokens.
Its documents lie by hash in blocks of about BLOCK_DOCS documents, as many as the source needs. Each pass over the source goes
through the blocks in a permutation of its own: whole passes first, then the blocks that the rest of the quota covers, the
last of them in part. A row of the mixture names its pass, block and position (tokens of its source before it); position
over quota is its place in the whole mixture, so that every prefix of the mixture has the weights.

Edge cases: documents of a null source form a source of their own; null and blank texts have no tokens and stay with
every whole pass; equal rows are told apart by their place in the hash order; an empty table gives an empty result; extra
columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, need, words, written

BLOCK_DOCS = 512
ROUNDS = 5
HALVINGS = 5


def token_count(text: Column) -> Column:
    return F.size(words(text)).cast("long")


def source_sums(docs: DataFrame) -> DataFrame:
    """``source, n_docs, n_tokens``; one row for each source, pre-aggregated before the shuffle."""
    return docs.groupBy("source").agg(F.count("*").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))


def _score(sums: DataFrame, exponents: list[float], budget: float, total: int) -> list:
    """Entropy (nats) and highest repetition of the mixture at each exponent."""
    share = F.col("n_tokens") / F.lit(float(total))
    powered = sums.select("n_tokens", share.alias("s"), F.explode(F.array(*map(F.lit, exponents))).alias("a")).withColumn("p", F.pow("s", "a"))
    # of p: z = sum p, entropy = ln z - sum p ln p / z; repetition = budget p / (z tokens)
    rows = powered.groupBy("a").agg(F.sum("p").alias("z"), F.sum(F.col("p") * F.log("p")).alias("plogp"), F.max(F.col("p") / F.col("n_tokens")).alias("top"))
    return rows.select("a", (F.log("z") - F.col("plogp") / F.col("z")).alias("entropy"), (F.lit(float(budget)) * F.col("top") / F.col("z")).alias("repeats")).orderBy("a").collect()


def find_exponent(sums: DataFrame, budget: float, total: int, entropy: float | None, repeats: float | None) -> float:
    """Bisection on [0, 1]. A lower exponent has more entropy and more repetition.

    For an entropy: the largest exponent that reaches it, 0 if none does. For a repetition limit: the smallest exponent
    within it, 1 if none is. With both the limit comes first, so the larger of the two counts.
    """

    def bisect(good, keep_low: bool) -> float:
        low, high = 0.0, 1.0  # keep_low: good at low
        ends = _score(sums, [low, high], budget, total)
        if good(ends[1] if keep_low else ends[0]):
            return high if keep_low else low
        if not good(ends[0] if keep_low else ends[1]):
            return low if keep_low else high
        for _ in range(ROUNDS):
            n = 1 << HALVINGS
            points = [low + (high - low) * i / n for i in range(1, n)]
            verdicts = [good(r) for r in _score(sums, points, budget, total)]
            edge = sum(verdicts) if keep_low else n - 1 - sum(verdicts)  # monotone: one change of sign
            grid = [low, *points, high]
            low, high = grid[edge], grid[edge + 1]
        return low if keep_low else high

    a = 1.0 if entropy is None else bisect(lambda r: r["entropy"] >= entropy, True)
    return a if repeats is None else max(a, bisect(lambda r: r["repeats"] <= repeats, False))


def spread(*parts: Column) -> Column:
    """60 bits of a digest of the parts, null apart from the empty text."""
    text = F.concat_ws("/", *[F.coalesce(x.cast("string"), F.lit("-")) for x in parts])
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def mix_plan(docs: DataFrame, budget: float | None = None, entropy_share: float | None = 0.9, entropy: float | None = None, repeats: float | None = 4.0, seed: int = 7) -> tuple[DataFrame, DataFrame]:
    """(sources, rows) of the mixture; ``docs`` needs ``doc_id, source, n_tokens``, one more ``_row`` if ids repeat.

    sources: ``source, n_docs, n_tokens, share, exponent, weight, quota, epochs, rest, n_blocks``. rows: a row for each copy of a document, the columns
    of ``docs`` with ``pass, block, block_order, position, progress``. budget: tokens of the mixture, by default as many as
    there are. entropy_share: the target as a share of the entropy of equal weights.
    """
    own = [c for c in docs.columns if c != "source"]
    docs = cut(docs.withColumn("_h", spread(F.lit(seed), *[F.col(f"`{c}`") for c in own])))
    sums = cut(source_sums(docs))
    total, n = sums.where("n_tokens > 0").agg(F.sum("n_tokens"), F.count("*")).first()
    total, budget = total or 0, float(total or 0) if budget is None else float(budget)
    scored = sums.where("n_tokens > 0")
    if n and entropy is None and entropy_share is not None:
        from math import log

        entropy = entropy_share * log(n)
    a = find_exponent(scored, budget, total, entropy, repeats) if n else 1.0
    share = F.col("n_tokens") / F.lit(float(total or 1))
    powered = F.when(F.col("n_tokens") > 0, F.pow(share, F.lit(a))).otherwise(F.lit(0.0))
    z = scored.agg(F.sum(F.pow(share, F.lit(a)))).first()[0] or 1.0
    sources = sums.select(
        "source", "n_docs", "n_tokens", share.alias("share"), F.lit(a).alias("exponent"), (powered / F.lit(z)).alias("weight"),
    ).withColumn("quota", F.round(F.col("weight") * F.lit(budget)).cast("long"))
    sources = sources.withColumn("epochs", F.when(F.col("n_tokens") > 0, F.floor(F.col("quota") / F.col("n_tokens"))).otherwise(F.lit(1)).cast("long"))
    rest = F.when(F.col("n_tokens") > 0, F.col("quota") - F.col("epochs") * F.col("n_tokens")).otherwise(F.lit(0)).cast("long")
    sources = cut(sources.withColumn("rest", rest).withColumn("n_blocks", F.ceil(F.col("n_docs") / BLOCK_DOCS).cast("long")))

    named = sources.select(F.col("source").alias("_s"), F.col("n_tokens").alias("whole"), "epochs", "rest", "quota", "n_blocks")
    keyed = docs.join(named.select("_s", "n_blocks"), F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
    keyed = keyed.withColumn("block", F.pmod(F.col("_h"), F.col("n_blocks"))).drop("n_blocks")
    # about BLOCK_DOCS documents meet in this window
    inside = Window.partitionBy("source", "block").orderBy("_h", "doc_id").rowsBetween(Window.unboundedPreceding, 0)
    keyed = cut(keyed.withColumn("upto", F.sum("n_tokens").over(inside)))
    # the schedule: a row for each block and pass, and a window over one pass of one source
    blocks = keyed.groupBy("source", "block").agg(F.sum("n_tokens").alias("block_tokens"))
    blocks = blocks.join(named, F.col("source").eqNullSafe(F.col("_s"))).drop("_s", "n_blocks")
    blocks = blocks.withColumn("pass", F.explode(F.sequence(F.lit(0).cast("long"), F.col("epochs"))))
    order = Window.partitionBy("source", "pass").orderBy(spread(F.lit(seed), F.col("pass"), F.col("block")), "block")
    before = F.coalesce(F.sum("block_tokens").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    blocks = blocks.withColumn("before", before).withColumn("block_order", F.row_number().over(order).cast("long"))
    # tokens that this block gives to the last pass: all, some or none
    room = F.greatest(F.lit(0), F.least("block_tokens", F.col("rest") - F.col("before")))
    blocks = blocks.withColumn("open", F.when(F.col("pass") < F.col("epochs"), F.lit(None).cast("long")).otherwise(room)).where("open is null or open > 0")
    blocks = blocks.select(F.col("source").alias("_s"), F.col("block").alias("_b"), "pass", "block_order", "before", "open", "whole", "quota")
    rows = keyed.join(blocks, F.col("source").eqNullSafe(F.col("_s")) & (F.col("block") == F.col("_b"))).where("open is null or upto <= open")
    position = (F.col("pass") * F.col("whole") + F.col("before") + F.col("upto") - F.col("n_tokens")).cast("long")
    rows = rows.withColumn("position", position).withColumn("progress", F.when(F.col("quota") > 0, F.col("position") / F.col("quota")).otherwise(F.lit(0.0)))
    return sources, rows.select("doc_id", "source", *[c for c in own if c != "doc_id"], "pass", "block", "block_order", "position", "progress")


def mix_documents(docs: DataFrame, **options) -> tuple[DataFrame, DataFrame]:
    """(sources, ``doc_id, source, n_tokens, pass, block, block_order, position, progress``) of whole documents."""
    d = need(docs, doc_id="long", source="string", text="string")
    return mix_plan(d.select("doc_id", "source", token_count(F.col("text")).alias("n_tokens")), **options)


def mixed_rows(docs: DataFrame, **options) -> DataFrame:
    """A row for each copy of a document in the mixture: all its columns, and ``pass, block, position, progress``."""
    columns = [c for c in ("doc_id", "text", "lang", "source", "n_chars") if c in docs.columns]
    d = written(need(docs, doc_id="long", text="string", lang="string", source="string", n_chars="long").withColumn("_row", F.monotonically_increasing_id()), "mix")
    _, plan = mix_plan(d.select("doc_id", "source", token_count(F.col("text")).alias("n_tokens"), "_row"), **options)
    copies = plan.groupBy("_row").agg(F.collect_list(F.struct("pass", "block", "position", "progress")).alias("_copies")).withColumnRenamed("_row", "_r")
    return d.join(copies, F.col("_row") == F.col("_r")).select(*columns, F.inline("_copies"))


def write_mixture(docs: DataFrame, path: str, **options) -> None:
    """The mixture as Parquet in its own order: files ascend in progress, and so do the rows of a file."""
    mixed_rows(docs, **options).repartitionByRange("progress", "source", "position").sortWithinPartitions("progress", "source", "position").write.parquet(path)
