"""Queries and DuckDB SQL of the training-data operators."""

from __future__ import annotations

from vecfloat.llm import (
    bpe_tree,
    langid,
    line_rules,
    minhash_dedup,
    preference_chat,
    quality_clf,
    secret_scan,
    source_mix,
    stream_dedup,
    token_binary,
)

QUERIES = {
    "op1_minhash_dedup": minhash_dedup.op1,
    "op2_source_mix": source_mix.op2,
    "op3_langid": langid.op3,
    "op4_preference_chat": preference_chat.op4,
    "op5_line_rules": line_rules.op5,
    "op6_secret_scan": secret_scan.op6,
    "op7_token_binary": token_binary.op7,
    "op8_quality_clf": quality_clf.op8,
    "op9_bpe_tree": bpe_tree.op9,
    "op10_stream_dedup": stream_dedup.op10,
}

_NEAR_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 4 THEN list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' '))
                                      WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS shingle FROM w
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b USING (shingle) WHERE a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM pairs JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach AS (SELECT doc_id AS d, doc_id AS r FROM documents UNION SELECT reach.d, ways.b FROM reach JOIN ways ON reach.r = ways.a),
least AS (SELECT d AS doc_id, min(r) AS component_id FROM reach GROUP BY d)
SELECT doc_id, coalesce(n, 0) AS n_shingles, component_id, doc_id = component_id AS kept FROM least LEFT JOIN n USING (doc_id)
"""

ORACLE_SQL = {
    "op1_minhash_dedup": _NEAR_SQL,
    "op4_preference_chat": preference_chat.OP4_SQL,
    "op5_line_rules": line_rules.OP5_SQL,
    "op10_stream_dedup": stream_dedup.OP10_SQL,
}
