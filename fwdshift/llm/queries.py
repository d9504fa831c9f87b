"""The registered queries of the ten operators, each over its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .common import table


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import contamination

    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import toxic_documents

    return toxic_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .neardup import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack

    return pack(table(spark, sf_dir, "documents"))


def op5_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secretscan import secrets_in

    return secrets_in(table(spark, sf_dir, "documents"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import scores

    return scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .tokencount import token_counts

    return token_counts(table(spark, sf_dir, "documents"))


def op8_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substring import repeats

    return repeats(table(spark, sf_dir, "documents"))


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language import languages

    return languages(table(spark, sf_dir, "documents"))


def op10_license(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .license import licenses

    return licenses(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_decontamination, op2_toxicity, op3_near_duplicates, op4_packing, op5_secrets, op6_quality, op7_token_counts, op8_substrings, op9_language, op10_license)}


OP1_SQL = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(text, '[\p{L}\p{N}_]+') AS w, string_split_regex(text, '[\p{L}\p{N}_]+') AS g
  FROM documents),
dl AS (SELECT doc_id, w, g, list_transform(w, lambda x : lower(x)) AS lw FROM d),
b AS (
  SELECT item_id, list_transform(regexp_extract_all(text, '[\p{L}\p{N}_]+'), lambda x : lower(x)) AS bw FROM benchmark),
pair AS (
  SELECT doc_id, item_id, w, g, lw, bw, len(bw) AS n FROM dl JOIN b
  ON contains(' ' || array_to_string(lw, ' ') || ' ', ' ' || array_to_string(bw, ' ') || ' ') WHERE len(bw) >= 1),
hit AS (
  SELECT doc_id, item_id, w, g, n,
         unnest(list_filter(range(1, len(w) - n + 2), lambda i : array_to_string(lw[i:i + n - 1], ' ') = array_to_string(bw, ' '))) AS i
  FROM pair)
SELECT doc_id, item_id,
       CAST(length(array_to_string(g[1:i], '')) + length(array_to_string(w[1:i - 1], '')) AS BIGINT) AS start_char,
       CAST(length(array_to_string(g[1:i + n - 1], '')) + length(array_to_string(w[1:i + n - 1], '')) AS BIGINT) AS end_char
FROM hit
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_decontamination": OP1_SQL}
