"""Queries of the training-data operators, and the SQL that checks them where SQL can."""

from __future__ import annotations

from ridsets.llm.bpe_stream import op8_streaming_bpe
from ridsets.llm.decontamination import op1_rare_seed_decontamination
from ridsets.llm.language_id import op9_output_code_language_id
from ridsets.llm.lm_scores import op4_attention_scores
from ridsets.llm.matroska import op10_matroska_columns
from ridsets.llm.near_duplicates import op2_min_max_near_duplicates
from ridsets.llm.pii_surrogates import op3_keyed_surrogates
from ridsets.llm.repeated_spans import op5_rabin_karp_spans
from ridsets.llm.sharding import op6_rendezvous_shards
from ridsets.llm.token_counts import op7_digest_cache_token_counts


def queries() -> dict:
    found = [op1_rare_seed_decontamination, op2_min_max_near_duplicates, op3_keyed_surrogates, op4_attention_scores, op5_rabin_karp_spans, op6_rendezvous_shards, op7_digest_cache_token_counts, op8_streaming_bpe, op9_output_code_language_id, op10_matroska_columns]
    return {f.__name__: f for f in found}


# Words are runs of characters outside blank and the five control characters 9 to 13.
_WORD = r"'[^\x20\x09-\x0D]+'"

_NEAR = f"""
WITH RECURSIVE w AS (
    SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), {_WORD}) AS ws FROM documents
), s AS (
    SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) < 5 THEN [ws] ELSE [ws[i : i + 4] FOR i IN range(1, len(ws) - 3)] END) AS g FROM w WHERE len(ws) > 0
), n AS (
    SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), shared AS (
    SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM s x JOIN s y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY ALL
), links AS (
    SELECT a, b FROM shared JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * k >= 75 * (p.n + q.n - k)
), both_ways AS (
    SELECT a, b FROM links UNION ALL SELECT b, a FROM links
), reach AS (
    SELECT doc_id AS d, doc_id AS r FROM documents UNION SELECT d, b FROM reach JOIN both_ways ON r = a
)
SELECT doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(r) AS component_id, doc_id = min(r) AS kept
FROM documents JOIN reach ON d = doc_id LEFT JOIN n USING (doc_id) GROUP BY doc_id
"""

_SPANS = f"""
WITH d AS (
    SELECT doc_id, regexp_extract_all(coalesce(text, ''), {_WORD}) AS ws FROM documents
), w AS (
    SELECT doc_id, unnest(ws) AS word, unnest(range(len(ws))) AS pos FROM d
), g AS (
    SELECT doc_id, word, pos, list(word) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND 19 FOLLOWING) AS k FROM w
), r AS (
    SELECT doc_id, word, pos, len(k) = 20 AND row_number() OVER (PARTITION BY k ORDER BY doc_id, pos) > 1 AS again FROM g
), c AS (
    SELECT doc_id, word, pos, max(again::INT) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN 19 PRECEDING AND CURRENT ROW) = 1 AS gone FROM r
), k AS (
    SELECT doc_id, count(*) FILTER (gone) AS n_removed, string_agg(word, ' ' ORDER BY pos) FILTER (NOT gone) AS kept FROM c GROUP BY doc_id
)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN k USING (doc_id)
"""


def oracle_sql() -> dict[str, str]:
    """For the operators that SQL can express; the others are tested against brute force in tests/llm."""
    return {"op2_min_max_near_duplicates": _NEAR, "op5_rabin_karp_spans": _SPANS}
