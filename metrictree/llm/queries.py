"""Registered queries of the subpackage, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import cap_filters, html_lstm, language_id, mixing, piece_viterbi, quality_rules, suffix_dedup, token_codec, url_cascade, weighted_minhash


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(_table(spark, sf_dir, "documents"))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge_documents(_table(spark, sf_dir, "documents")).drop("shrunk_rate")


def vocabulary(name: str) -> str:
    from metrictree import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op3_token_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_codec.encode_and_read(_table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op4_weighted_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return weighted_minhash.near_duplicates(_table(spark, sf_dir, "documents"))


def op5_html_lstm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_lstm.extract_text(_table(spark, sf_dir, "pages"))


def op6_piece_viterbi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_viterbi.encode_documents(_table(spark, sf_dir, "documents"), vocabulary("piece_bpe_32k.model"), with_ids=False)


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A row for each copy of a document in the mixture: its pass, block and position."""
    return mixing.mix_documents(_table(spark, sf_dir, "documents"))[1]


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = _table(spark, sf_dir, "pages")
    return url_cascade.filter_urls(pages, url_cascade.term_list(pages)).drop("listed")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify_languages(_table(spark, sf_dir, "documents"))


def op10_cap_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cap_filters.link_vectors(_table(spark, sf_dir, "embeddings"))


QUERIES = {f.__name__: f for f in (op1_suffix_dedup, op2_quality_rules, op3_token_codec, op4_weighted_minhash, op5_html_lstm, op6_piece_viterbi, op7_mixing, op8_url_filter, op9_language_id, op10_cap_filters)}

_RULE_SQL = "\n".join(
    f"    WHEN (host = '{h}' OR host LIKE '%.{h}') AND starts_with(path, '/{p}') THEN '{act} {h}/{p}'"
    for act, h, p in ((a, *t.partition("/")[::2]) for a, t in sorted(url_cascade.RULES, key=lambda r: -len(r[1])))
)

ORACLE = {
    "op2_quality_rules": """
WITH t AS (SELECT doc_id, source, coalesce(text, '') AS text FROM documents),
w AS (SELECT *, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') AS ws,
    list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls FROM t),
g AS (SELECT *, row_number() OVER () AS r FROM w),
grams AS (SELECT r, i, ws[i] || chr(1) || ws[i+1] || chr(1) || ws[i+2] AS gram FROM (SELECT r, ws, unnest(range(1, len(ws) - 1)) AS i FROM g)),
dup AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, gram) AS c FROM grams) WHERE c > 1),
rep AS (SELECT r, count(DISTINCT i + d) AS n FROM dup, (SELECT unnest([0, 1, 2]) AS d) GROUP BY r),
s AS (SELECT doc_id, source, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars,
    len(regexp_extract_all(text, '[#*$%&|<>]'))::BIGINT AS n_symbols,
    (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines, coalesce(n, 0)::BIGINT AS n_repeat_words
  FROM g LEFT JOIN rep USING (r)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM s),
h AS (SELECT source AS host, count(*)::DOUBLE AS n, sum(base_failed::INT)::DOUBLE AS f FROM b WHERE source IS NOT NULL GROUP BY 1),
p AS (SELECT avg(f / n) AS m, CASE WHEN var_pop(f / n) > 0 THEN avg(f / n) * (1 - avg(f / n)) / var_pop(f / n) - 1 ELSE 1000.0 END AS raw FROM h),
v AS (SELECT host, (f + greatest(1.0, least(1000.0, raw)) * m) / (n + greatest(1.0, least(1000.0, raw))) > 0.8 AS host_failed FROM h, p)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND NOT coalesce(host_failed, FALSE) AS kept
FROM b LEFT JOIN v ON source = host
""",
    "op7_mixing": f"""
WITH RECURSIVE t AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS n_tokens FROM documents),
k AS (SELECT *, ('0x' || substr(md5('7/' || coalesce(doc_id::VARCHAR, '-') || '/' || n_tokens), 1, 15))::BIGINT AS h FROM t),
sums AS (SELECT source, count(*) AS n_docs, sum(n_tokens)::BIGINT AS whole FROM k GROUP BY 1),
g AS (SELECT list(whole::DOUBLE) AS w, sum(whole)::DOUBLE AS total, 0.9 * ln(count(*)) AS target FROM sums WHERE whole > 0),
f AS (SELECT w, total, target, list_transform(w, lambda x: x / total) AS s FROM g),
-- halvings for the entropy (the largest exponent that reaches it) and for the repetition limit (the smallest within it)
e(i, lo, hi) AS (SELECT 0, 0.0::DOUBLE, 1.0::DOUBLE UNION ALL
  SELECT i + 1, CASE WHEN ok THEN mid ELSE lo END, CASE WHEN ok THEN hi ELSE mid END FROM (
    SELECT i, lo, hi, (lo + hi) / 2 AS mid,
      ln(list_sum(list_transform(s, lambda x: pow(x, (lo + hi) / 2))))
        - list_sum(list_transform(s, lambda x: pow(x, (lo + hi) / 2) * ln(pow(x, (lo + hi) / 2)))) / list_sum(list_transform(s, lambda x: pow(x, (lo + hi) / 2))) >= target AS ok
    FROM e, f WHERE i < {mixing.ROUNDS * mixing.HALVINGS})),
r(i, lo, hi) AS (SELECT 0, 0.0::DOUBLE, 1.0::DOUBLE UNION ALL
  SELECT i + 1, CASE WHEN ok THEN lo ELSE mid END, CASE WHEN ok THEN mid ELSE hi END FROM (
    SELECT i, lo, hi, (lo + hi) / 2 AS mid,
      total * list_max(list_transform(w, lambda x: pow(x / total, (lo + hi) / 2) / x)) / list_sum(list_transform(s, lambda x: pow(x, (lo + hi) / 2))) <= 4.0 AS ok
    FROM r, f WHERE i < {mixing.ROUNDS * mixing.HALVINGS})),
ends AS (SELECT ln(list_sum(s)) - list_sum(list_transform(s, lambda x: x * ln(x))) / list_sum(s) >= target AS e1, ln(len(s)) >= target AS e0,
  total * list_max(list_transform(w, lambda x: 1 / x)) / len(s) <= 4.0 AS r0, total * list_max(list_transform(w, lambda x: x / total / x)) / list_sum(s) <= 4.0 AS r1 FROM f),
a AS (SELECT greatest(CASE WHEN e1 THEN 1.0 WHEN NOT e0 THEN 0.0 ELSE (SELECT lo FROM e ORDER BY i DESC LIMIT 1) END,
  CASE WHEN r0 THEN 0.0 WHEN NOT r1 THEN 1.0 ELSE (SELECT hi FROM r ORDER BY i DESC LIMIT 1) END) AS a FROM ends),
q AS (SELECT source, n_docs, whole, CASE WHEN whole > 0 THEN round(pow(whole / total, a) / (SELECT sum(pow(whole / total, a)) FROM sums, f, a WHERE whole > 0) * total)::BIGINT ELSE 0 END AS quota FROM sums LEFT JOIN f ON TRUE LEFT JOIN a ON TRUE),
b AS (SELECT *, CASE WHEN whole > 0 THEN quota // whole ELSE 1 END AS epochs, CASE WHEN whole > 0 THEN quota % whole ELSE 0 END AS rest, (n_docs + {mixing.BLOCK_DOCS - 1}) // {mixing.BLOCK_DOCS} AS n_blocks FROM q),
d AS (SELECT doc_id, k.source, n_tokens, h, h % n_blocks AS block FROM k JOIN b ON k.source IS NOT DISTINCT FROM b.source),
u AS (SELECT *, sum(n_tokens) OVER (PARTITION BY source, block ORDER BY h, doc_id ROWS UNBOUNDED PRECEDING)::BIGINT AS upto FROM d),
c AS (SELECT source, block, sum(n_tokens)::BIGINT AS block_tokens FROM d GROUP BY 1, 2),
x AS (SELECT c.*, whole, quota, epochs, rest, unnest(range(0, epochs + 1)) AS pass FROM c JOIN b ON c.source IS NOT DISTINCT FROM b.source),
y AS (SELECT *, row_number() OVER w AS block_order, coalesce(sum(block_tokens) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before FROM x
  WINDOW w AS (PARTITION BY source, pass ORDER BY ('0x' || substr(md5('7/' || pass || '/' || block), 1, 15))::BIGINT, block)),
z AS (SELECT *, CASE WHEN pass = epochs THEN greatest(0, least(block_tokens, rest - before)) END AS open FROM y)
SELECT doc_id, u.source, n_tokens, pass, u.block, block_order, (pass * whole + before + upto - n_tokens)::BIGINT AS position,
  CASE WHEN quota > 0 THEN (pass * whole + before + upto - n_tokens)::DOUBLE / quota ELSE 0.0 END AS progress
FROM u JOIN z ON u.source IS NOT DISTINCT FROM z.source AND u.block = z.block
WHERE open IS NULL OR (open > 0 AND upto <= open)
""",
    "op8_url_filter": f"""
WITH a AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
b AS (SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
  regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM a),
c AS (SELECT *, CASE
{_RULE_SQL}
    END AS hit FROM b)
SELECT page_id, host, path, split_part(hit, ' ', 2) AS rule,
  CASE WHEN hit IS NOT NULL THEN split_part(hit, ' ', 1)
    WHEN regexp_matches(host, '(^|[.-])({"|".join(url_cascade.TERMS)})([.-]|$)') THEN 'block' ELSE 'allow' END AS verdict
FROM c
""",
}
