"""Queries over the whole given tables, and SQL where it can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .common import table


def op1_permutation_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import permutation_index

    return permutation_index.nearest(table(spark, sf_dir, "embeddings"))


def op2_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import toxicity_chain

    return toxicity_chain.predict(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import suffix_dedup

    return suffix_dedup.report(table(spark, sf_dir, "documents"))


def op4_bpe_lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    from topojoin import _tokenizer_assets

    from . import bpe_lexicon

    return bpe_lexicon.encode_decode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op5_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import length_buckets

    return length_buckets.pack(table(spark, sf_dir, "documents"))


def op6_parity_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import parity_join

    return parity_join.components(table(spark, sf_dir, "documents"))


def op7_quality_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import quality_fm

    return quality_fm.scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_norm_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import norm_topk

    return norm_topk.top_products(table(spark, sf_dir, "embeddings"))


def op9_cdc_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import cdc_dedup

    return cdc_dedup.report(table(spark, sf_dir, "documents"))


def op10_pii_boost(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import pii_boost

    return pii_boost.find(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (
    op1_permutation_index, op2_toxicity_chain, op3_suffix_dedup, op4_bpe_lexicon, op5_length_buckets,
    op6_parity_join, op7_quality_fm,
    op8_norm_topk, op9_cdc_dedup, op10_pii_boost
)}
#: The exact search. Integer products, so both engines agree to the last digit.
_OP8 = """
WITH v AS (
  SELECT CAST(vec_id AS BIGINT) AS vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS vec
  FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, x.vec_id, CAST(list_dot_product(CAST(q.vec AS DOUBLE[]), CAST(x.vec AS DOUBLE[])) AS BIGINT) AS score
  FROM v q JOIN v x ON q.vec_id % 100 = 0 AND q.vec_id <> x.vec_id
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""

#: Every string of 100 bytes, as hexadecimal digits, with its place among equal ones. Strings overlap, so runs are islands of places.
_OP3 = """
WITH d AS (
  SELECT CAST(doc_id AS BIGINT) AS doc_id, hex(encode(coalesce(text, ''))) AS digits FROM documents
), stretches AS (
  SELECT doc_id, 200 * j AS base, substr(digits, 400 * j + 1, 598) AS stretch
  FROM (SELECT doc_id, digits, unnest(range(0, strlen(digits) // 400 + 1)) AS j FROM d)
), numbered AS (
  SELECT doc_id, base + i AS place, row_number() OVER (PARTITION BY substr(stretch, 2 * i + 1, 200) ORDER BY doc_id, base + i) AS nth
  FROM (SELECT doc_id, base, stretch, unnest(range(0, greatest(strlen(stretch) // 2 - 99, 0))) AS i FROM stretches)
), again AS (
  SELECT doc_id, place, CASE WHEN place <= lag(place) OVER (PARTITION BY doc_id ORDER BY place) + 100 THEN 0 ELSE 1 END AS opens FROM numbered WHERE nth > 1
), runs AS (
  SELECT doc_id, min(place) AS low, max(place) + 100 AS high
  FROM (SELECT doc_id, place, sum(opens) OVER (PARTITION BY doc_id ORDER BY place) AS run FROM again) GROUP BY doc_id, run
), edges AS (
  SELECT doc_id, low, high FROM runs UNION ALL SELECT doc_id, strlen(digits) // 2, NULL FROM d
), pieces AS (
  SELECT doc_id, low, high, coalesce(lag(high) OVER (PARTITION BY doc_id ORDER BY low, high NULLS LAST), 0) AS since FROM edges
)
SELECT p.doc_id, CAST(any_value(strlen(d.digits)) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(sum(p.high - p.low), 0) AS BIGINT) AS n_removed,
  count(p.high) AS n_spans,
  sha256(unhex(string_agg(substr(d.digits, 2 * p.since + 1, 2 * greatest(p.low - p.since, 0)), '' ORDER BY p.low, p.high NULLS LAST))) AS kept_sha256
FROM pieces p JOIN d ON p.doc_id = d.doc_id GROUP BY p.doc_id
"""

#: Sets of shingles, joined by their shingles; ids travel along links to larger ones.
_OP6 = """
WITH RECURSIVE w AS (
  SELECT CAST(doc_id AS BIGINT) AS doc_id,
    regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS words
  FROM documents
), each AS (
  SELECT doc_id, unnest(words) AS word, generate_subscripts(words, 1) AS i FROM w
), four AS (
  SELECT doc_id, word, lead(word, 1) OVER o AS word2, lead(word, 2) OVER o AS word3, lead(word, 3) OVER o AS word4
  FROM each WINDOW o AS (PARTITION BY doc_id ORDER BY i)
), shingles AS (
  SELECT DISTINCT doc_id, word || ' ' || word2 || ' ' || word3 || ' ' || word4 AS shingle FROM four WHERE word4 IS NOT NULL
  UNION ALL SELECT doc_id, array_to_string(words, ' ') FROM w WHERE len(words) BETWEEN 1 AND 3
), g AS (
  SELECT doc_id, shingle, count(*) OVER (PARTITION BY doc_id) AS n FROM shingles
), link AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM g a JOIN g b ON a.shingle = b.shingle AND a.doc_id <> b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))
), reach AS (
  SELECT doc_id, doc_id AS root FROM w UNION SELECT link.b, reach.root FROM reach JOIN link ON reach.doc_id = link.a AND link.b > reach.root
)
SELECT reach.doc_id, coalesce(any_value(sizes.n), 0) AS n_shingles, min(reach.root) AS component_id
FROM reach LEFT JOIN (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id) sizes ON reach.doc_id = sizes.doc_id GROUP BY reach.doc_id
"""

ORACLE: dict[str, str] = {"op3_suffix_dedup": _OP3, "op6_parity_join": _OP6, "op8_norm_topk": _OP8}
