"""Driver queries of the training-data operators, and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .backoff_lm import lm_report
from .content_sort import exact_copies
from .decontamination import decontamination_report
from .language_id import language_report
from .license_scan import license_report
from .line_dedup import line_report
from .preference_format import preference_report
from .prefix_groups import similar_components
from .shared import table
from .toxicity import toxicity_report
from .word_bpe import encoding_digests

def vocabulary(name: str = "word_bpe_49k.json") -> str:
    """Where a public tokenizer's file lies on this machine."""
    from heavyfreq import _tokenizer_assets

    return _tokenizer_assets.path(name)


A_TO_Z = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_report(table(spark, sf_dir, "documents", "doc_id", "text"))


def op2_preference_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return preference_report(table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text"))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_report(table(spark, sf_dir, "documents", "doc_id", "text"))


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_copies(table(spark, sf_dir, "documents", "doc_id", "text"))


def op5_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_report(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_report(table(spark, sf_dir, "documents", "doc_id", "text", "lang"))


def op7_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoding_digests(table(spark, sf_dir, "documents", "doc_id", "text"), vocabulary())


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination_report(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text"))


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_components(table(spark, sf_dir, "documents", "doc_id", "text"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity_report(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "toxic"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_license_scan": op1_license_scan,
    "op2_preference_format": op2_preference_format,
    "op3_line_dedup": op3_line_dedup,
    "op4_exact_dedup": op4_exact_dedup,
    "op5_lm_scoring": op5_lm_scoring,
    "op6_language_id": op6_language_id,
    "op7_bpe": op7_bpe,
    "op8_decontamination": op8_decontamination,
    "op9_jaccard_join": op9_jaccard_join,
    "op10_toxicity": op10_toxicity,
}

ORACLE_SQL: dict[str, str] = {
    "op2_preference_format": """
        WITH t AS (SELECT conv_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn, coalesce(role, ''), coalesce(text, '')) AS k, coalesce(role, '') AS role, coalesce(text, '') AS text
                   FROM conversations WHERE conv_id IS NOT NULL),
        convs AS (SELECT DISTINCT conv_id FROM t),
        replies AS (SELECT conv_id, count(*) AS m, min(k) AS first_k, max(k) AS last_k FROM t WHERE role = 'assistant' GROUP BY 1),
        side AS (
            SELECT 'neighbour' AS kind, CAST(floor(conv_id / 2.0) AS BIGINT) AS pair_id, CASE WHEN conv_id % 2 = 0 THEN 'c' ELSE 'r' END AS s, k, role, text FROM t
            WHERE conv_id % 2 = 0 AND conv_id + 1 IN (SELECT conv_id FROM convs) OR conv_id % 2 <> 0 AND conv_id - 1 IN (SELECT conv_id FROM convs)
            UNION ALL SELECT 'stale', conv_id, 'c', k, role, text FROM t JOIN replies USING (conv_id) WHERE m >= 2
            UNION ALL SELECT 'stale', t.conv_id, 'r', t.k, t.role, CASE WHEN t.k = last_k THEN f.text ELSE t.text END
                      FROM t JOIN replies USING (conv_id) JOIN t AS f ON f.conv_id = t.conv_id AND f.k = first_k WHERE m >= 2),
        pairs AS (SELECT DISTINCT kind, pair_id FROM side),
        met AS (SELECT kind, pair_id, k, count(*) = 2 AND count(DISTINCT role) = 1 AND count(DISTINCT text) = 1 AS same FROM side GROUP BY 1, 2, 3),
        common AS (SELECT kind, pair_id, coalesce(min(k) FILTER (NOT same) - 1, max(k)) AS n_common FROM met GROUP BY 1, 2),
        shown AS (SELECT side.*, n_common, '<|' || role || '|>' || chr(10) AS head, '<|' || role || '|>' || chr(10) || text || chr(10) AS whole FROM side JOIN common USING (kind, pair_id)),
        placed AS (SELECT *, coalesce(sum(length(whole)) OVER (PARTITION BY kind, pair_id, s, k <= n_common ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + length(head) AS spot FROM shown),
        text AS (SELECT kind, pair_id, max(n_common) AS n_common,
            coalesce(string_agg(whole, '' ORDER BY k) FILTER (s = 'c' AND k <= n_common), '') AS prompt,
            coalesce(string_agg(whole, '' ORDER BY k) FILTER (s = 'c' AND k > n_common), '') AS chosen,
            coalesce(string_agg(spot || ':' || (spot + length(text)), ',' ORDER BY k) FILTER (s = 'c' AND k > n_common AND role = 'assistant'), '') AS chosen_mask,
            coalesce(string_agg(whole, '' ORDER BY k) FILTER (s = 'r' AND k > n_common), '') AS rejected,
            coalesce(string_agg(spot || ':' || (spot + length(text)), ',' ORDER BY k) FILTER (s = 'r' AND k > n_common AND role = 'assistant'), '') AS rejected_mask
            FROM placed GROUP BY 1, 2)
        SELECT * FROM text
    """,
    "op8_decontamination": f"""
        WITH d AS (SELECT doc_id, coalesce(regexp_extract_all(translate(coalesce(text, ''), {A_TO_Z}), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), []) AS w FROM documents),
        i AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), {A_TO_Z}), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
        win AS (SELECT DISTINCT item_id, least(len(w), 10) AS size, array_to_string(w[p : p + least(len(w), 10) - 1], ' ') AS phrase
                FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS p FROM i WHERE len(w) > 0)),
        sizes AS (SELECT DISTINCT size FROM win),
        pos AS (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS p FROM d),
        occ AS (SELECT doc_id, p, size, item_id FROM (SELECT doc_id, p, size, array_to_string(w[p : p + size - 1], ' ') AS phrase FROM pos, sizes WHERE p + size - 1 <= len(w)) JOIN win USING (size, phrase)),
        hit AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT doc_id, unnest(range(p, p + size)) AS q FROM occ) GROUP BY 1),
        its AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item_id FROM occ) GROUP BY 1)
        SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
        FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN its USING (doc_id)
    """,
    "op4_exact_dedup": f"""
        WITH t AS (SELECT doc_id, sha256(translate(coalesce(text, ''), {A_TO_Z})) AS text_sha256 FROM documents),
        g AS (SELECT text_sha256, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY 1)
        SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM t JOIN g USING (text_sha256)
    """,
}
