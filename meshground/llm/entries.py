"""The registered queries of this folder and, where SQL can say the same, their DuckDB text."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshground.llm import bpe, decontaminate, licenses, line_dedup, near_dup, quality_lm, quality_rules, secrets_scan, substring_dedup, toxicity


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer() -> tuple[str, str]:
    """Path of the rank file and the split pattern of the public tokenizer."""
    from meshground import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def op1_quality_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    trusted = _table(spark, sf_dir, "labels").where("quality = 1")
    return quality_lm.judged(_table(spark, sf_dir, "documents"), trusted)


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.judged(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op3_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(_table(spark, sf_dir, "documents")).drop("n_class_links")


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judged(_table(spark, sf_dir, "documents")).select("doc_id", *quality_rules.COUNTS, "base_failed", "kept")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.scored(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op6_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scanned(_table(spark, sf_dir, "documents")).drop("blocks")


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets_scan.scanned(_table(spark, sf_dir, "documents"))


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.deduplicated(_table(spark, sf_dir, "documents"))


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.deduplicated(_table(spark, sf_dir, "documents").select("doc_id", "text"), every=True)
    return done.select("doc_id", "n_lines", "n_equal_removed", "n_near_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encoded(_table(spark, sf_dir, "documents"), *tokenizer(), with_ids=False)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    made = (
        op1_quality_lm, op2_decontaminate, op3_near_dup, op4_quality_rules, op5_toxicity,
        op6_licenses, op7_secrets, op8_substring_dedup, op9_line_dedup, op10_byte_bpe,
    )
    return {f.__name__: f for f in made}


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORD = r"'[^\x20\x09-\x0D]+'"

OP3_SQL = f"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all({_LOWER}, {_WORD}) AS w FROM documents),
shingles AS (
  SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN w ELSE w[i:i + 4] END AS s
  FROM words, LATERAL (SELECT unnest(range(1, greatest(2, len(w) - 3))) AS i) WHERE len(w) > 0),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
pairs AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n
  FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY ALL),
links AS (
  SELECT a, b FROM pairs JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b
  WHERE 100 * pairs.n >= 85 * (x.n + y.n - pairs.n)),
reach(a, b) AS (
  SELECT doc_id, doc_id FROM documents
  UNION SELECT reach.a, links.b FROM reach JOIN links ON links.a = reach.b)
SELECT d.doc_id, CAST(coalesce(sizes.n, 0) AS BIGINT) AS n_shingles, c.component_id, d.doc_id = c.component_id AS kept
FROM documents d JOIN (SELECT a, min(b) AS component_id FROM reach GROUP BY a) c ON c.a = d.doc_id
LEFT JOIN sizes ON sizes.doc_id = d.doc_id
"""

_STOPS = ", ".join(f"'{w}'" for w in dict.fromkeys(quality_rules.STOP_WORDS))

OP4_SQL = rf"""
WITH base AS (
  SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), {_WORD}) AS w,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, {_WORD})) AS l FROM documents),
wins AS (
  SELECT doc_id, i, w[i:i + 7] AS s FROM base, LATERAL (SELECT unnest(range(1, len(w) - 6)) AS i)),
twice AS (
  SELECT doc_id, unnest(range(i, i + 8)) AS p FROM (
    SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, s) AS n FROM wins) WHERE n > 1),
covered AS (SELECT doc_id, count(DISTINCT p) AS n FROM twice GROUP BY doc_id),
m AS (
  SELECT doc_id, len(w) AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) AS word_chars,
    length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS n_symbols, len(l) - len(list_distinct(l)) AS n_dup_lines, len(l) AS n_lines,
    coalesce(covered.n, 0) AS n_repeat_words, length(regexp_replace(t, '[^\p{{L}}]', '', 'g')) AS letters,
    len(list_filter(w, lambda x: lower(x) IN ({_STOPS}))) AS stops,
    len(list_filter(l, lambda x: regexp_matches(x, '^\s*[-*•]'))) AS bullets,
    len(list_filter(l, lambda x: regexp_matches(x, '(\.\.\.|…)\s*$'))) AS ellipses
  FROM base LEFT JOIN covered USING (doc_id)),
v AS (SELECT *, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed FROM m)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols,
  CAST(n_dup_lines AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed,
  NOT base_failed AND word_chars / n_words BETWEEN 2.0 AND 18.0 AND n_symbols / n_words <= 0.25
    AND n_dup_lines / n_lines <= 0.5 AND letters / word_chars >= 0.6 AND (n_words < 100 OR stops / n_words >= 0.01)
    AND bullets / n_lines <= 0.9 AND ellipses / n_lines <= 0.5 AS kept
FROM v
"""


def oracle_sql() -> dict[str, str]:
    return {"op3_near_dup": OP3_SQL, "op4_quality_rules": OP4_SQL}
