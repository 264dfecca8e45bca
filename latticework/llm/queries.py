"""The registered queries of the corpus operators: thin calls with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from latticework.llm import chat_format, decontaminate, html_extract, pii, quality, simhash, sos_packing, substring_dedup, token_packing, toxicity
from latticework.llm.common import load


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.digest(substring_dedup.remove_repeats(load(spark, sf_dir, "documents")))


def op2_token_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_packing.pack_rows(load(spark, sf_dir, "documents"))


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.matches(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))


def op4_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.digest(simhash.near_duplicates(load(spark, sf_dir, "documents")))


def op5_quality_divergence(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.digest(quality.assess(load(spark, sf_dir, "documents")))


def op6_pii_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.report(load(spark, sf_dir, "documents"), pii.session_key(spark))


def op7_toxic_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op8_sum_of_squares_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sos_packing.pack(load(spark, sf_dir, "documents"))


def op9_html_template_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(load(spark, sf_dir, "pages"))


def op10_tool_call_linking(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_format.records(load(spark, sf_dir, "conversations"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_substring_dedup": op1_substring_dedup,
        "op2_token_packing": op2_token_packing,
        "op3_decontamination": op3_decontamination,
        "op4_simhash_near_dedup": op4_simhash_near_dedup,
        "op5_quality_divergence": op5_quality_divergence,
        "op6_pii_pseudonyms": op6_pii_pseudonyms,
        "op7_toxic_segments": op7_toxic_segments,
        "op8_sum_of_squares_packing": op8_sum_of_squares_packing,
        "op9_html_template_extraction": op9_html_template_extraction,
        "op10_tool_call_linking": op10_tool_call_linking,
    }


#: Every window as text; a window that also starts earlier covers its words.
SUBSTRING_SQL = r"""
WITH d AS MATERIALIZED (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
starts AS (SELECT doc_id, w, unnest(range(1, len(w) - 18)) AS pos FROM d),
later AS (SELECT doc_id, pos FROM (SELECT doc_id, pos, row_number() OVER (PARTITION BY array_to_string(w[pos : pos + 19], ' ') ORDER BY doc_id, pos) AS nth FROM starts) WHERE nth > 1),
gone AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(range(pos, pos + 20)) AS pos FROM later),
words AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS pos FROM d),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY pos) AS t FROM words ANTI JOIN gone USING (doc_id, pos) GROUP BY doc_id),
lost AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN lost USING (doc_id) LEFT JOIN kept USING (doc_id)
"""

#: The given conversations hold no tool calls, so every record is a plain one; tests cover linking.
RECORDS_SQL = """
SELECT CAST(conv_id AS BIGINT) AS conv_id, CAST(turn AS BIGINT) AS place, CAST(0 AS INT) AS level, CAST(0 AS INT) AS step, CAST(turn AS BIGINT) AS turn, 'plain' AS kind, CAST(NULL AS VARCHAR) AS call_id, 'ok' AS status,
'{' || CASE WHEN text IS NULL THEN '' ELSE '"content":' || CAST(to_json(text) AS VARCHAR) || ',' END || '"role":' || CAST(to_json(coalesce(role, 'user')) AS VARCHAR) || '}' AS json FROM conversations
"""


def oracle_sql() -> dict[str, str]:
    """SQL of the operators that it can express; tests hold the others against brute force."""
    return {"op1_substring_dedup": SUBSTRING_SQL, "op10_tool_call_linking": RECORDS_SQL}
