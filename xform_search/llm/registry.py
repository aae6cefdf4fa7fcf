"""The ten operators' queries and their SQL."""

from __future__ import annotations

from xform_search.llm import chat_format, ctph, decontam, language_id, license_scan, line_dedup, pii, quality, sentencepiece_bpe, simhash
from xform_search.llm.textkit import sql_words

_BENCH_SQL = f"""
WITH d AS (SELECT doc_id, {sql_words("text")} AS w FROM documents),
b AS (SELECT item_id, {sql_words("text")} AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS win
       FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM b WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS win
       FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, sizes WHERE len(w) >= n)),
m AS (SELECT DISTINCT doc_id, dw.n, i, item_id FROM dw JOIN bw USING (n, win)),
h AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM m) GROUP BY doc_id),
t AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS items FROM m GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN t USING (doc_id)
"""


def queries() -> dict:
    return {
        "op1_line_dedup": line_dedup.op1_line_dedup,
        "op2_license_scan": license_scan.op2_license_scan,
        "op3_language_id": language_id.op3_language_id,
        "op4_quality_classifier": quality.op4_quality_classifier,
        "op5_chat_formatting": chat_format.op5_chat_formatting,
        "op6_simhash_near_dedup": simhash.op6_simhash_near_dedup,
        "op8_document_fingerprints": ctph.op8_document_fingerprints,
        "op7_sentencepiece": sentencepiece_bpe.op7_sentencepiece,
        "op9_personal_data": pii.op9_personal_data,
        "op10_benchmark_decontamination": decontam.op10_benchmark_decontamination,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_line_dedup": line_dedup.ORACLE_SQL, "op5_chat_formatting": chat_format.ORACLE_SQL, "op10_benchmark_decontamination": _BENCH_SQL}
