"""The registered queries of the training-data operators, and their oracle SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from depkeeper import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import byte_bpe, exact_dedup, kneser_ney, mixing, quality_rules, secrets_scan, simhash, suffix_dedup, token_counts, url_filter
from .common import table

MULTI_VOCABULARY = "byte_bpe_multi_50k.tiktoken"


def multi_vocabulary() -> byte_bpe.Vocabulary:
    return byte_bpe.Vocabulary.read(_tokenizer_assets.path(MULTI_VOCABULARY), _tokenizer_assets.PATTERN)


#: The rules of the URL query.
URL_RULES = [
    ("com", "/en/", "block"),
    ("example.com", "/en/7", "allow"),
    ("net", "/de/", "block"),
    ("example.net", "/de/8", "block"),
    ("org", "/es/", "block"),
]


def single_vocabulary() -> byte_bpe.Vocabulary:
    return byte_bpe.Vocabulary.read(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = url_filter.rules_table(spark, URL_RULES)
    return url_filter.judge_urls(table(spark, sf_dir, "pages"), rules, url_filter.UrlModel.fit(url_filter.labelled_urls()))


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets_scan.secret_report(table(spark, sf_dir, "documents"))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.context_table(token_counts.length_histogram(table(spark, sf_dir, "documents"), single_vocabulary()))


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kneser_ney.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.round_trip(table(spark, sf_dir, "documents"), multi_vocabulary())


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(table(spark, sf_dir, "documents"))


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.repetition_report(table(spark, sf_dir, "documents"))


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_groups(table(spark, sf_dir, "documents"), shingle=3, distance=2)


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_report(table(spark, sf_dir, "documents"))


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.dedup_report(table(spark, sf_dir, "documents"))


OP4_SQL = r"""
WITH t AS (
  SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents
)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, text_sha256
FROM t WINDOW w AS (PARTITION BY text_sha256)
"""

OP9_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, 1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 AS weight FROM d GROUP BY source
), o AS (
  SELECT *, row_number() OVER (ORDER BY 3 * source_size / weight, source NULLS LAST) AS k FROM s
), l AS (
  SELECT max((a.total - a.before) / (a.weights - a.weights_before)) AS level FROM (
    SELECT CAST(sum(source_size) OVER () AS DOUBLE) AS total, CAST(sum(weight) OVER () AS DOUBLE) AS weights,
      CAST(coalesce(sum(3 * source_size) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE) AS before,
      CAST(coalesce(sum(weight) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE) AS weights_before
    FROM o) a
), t AS (
  SELECT source, source_size, least(CAST(3 * source_size AS DOUBLE), level * weight) AS target FROM s, l
), c AS (
  SELECT d.doc_id, d.source, d.size, t.source_size, t.target, CAST(round(t.target) AS BIGINT) AS words,
    sum(d.size) OVER (PARTITION BY d.source ORDER BY md5('42:' || d.doc_id), d.doc_id ROWS UNBOUNDED PRECEDING) AS upto
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, source, size, source_size, target, CAST(CASE WHEN size = 0 THEN 0 ELSE
  size * (words // source_size + CASE WHEN 2 * upto - size < 2 * (words % source_size) THEN 1 ELSE 0 END) END AS BIGINT) AS taken
FROM c
"""

_QUERIES = {
    "op1_url_filter": op1,
    "op2_byte_bpe": op2,
    "op3_secrets": op3,
    "op4_exact_dedup": op4,
    "op5_quality_rules": op5,
    "op6_simhash_groups": op6,
    "op7_token_counts": op7,
    "op8_kneser_ney": op8,
    "op9_mixing": op9,
    "op10_suffix_dedup": op10,
}
_SQL = {"op4_exact_dedup": OP4_SQL, "op9_mixing": OP9_SQL}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
