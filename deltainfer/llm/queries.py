"""The corpus operators' registered queries and their SQL."""

from __future__ import annotations

from deltainfer.llm import ann, decontaminate, langid, near_dedup, packing, quality, secret_scan, surrogates, tokens, urls

QUERIES = {
    "op1_quality_classifier": quality.op1_quality_classifier,
    "op2_token_shards": tokens.op2_token_shards,
    "op3_cross_polytope_search": ann.op3_cross_polytope_search,
    "op4_url_filter": urls.op4_url_filter,
    "op5_minhash_near_dedup": near_dedup.op5_minhash_near_dedup,
    "op6_retrieval_packing": packing.op6_retrieval_packing,
    "op7_benchmark_decontamination": decontaminate.op7_benchmark_decontamination,
    "op8_pii_surrogates": surrogates.op8_pii_surrogates,
    "op9_secret_scan": secret_scan.op9_secret_scan,
    "op10_language_id": langid.op10_language_id,
}

#: Links by counting common shingles of every pair that has one, components by reach.
_NEAR_DUPLICATES = r"""WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS t FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(t[i : i + 4], ' ') AS g FROM (SELECT doc_id, t, unnest(range(1, greatest(len(t) - 4, 1) + 1)) AS i FROM w WHERE len(t) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
common AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS (SELECT x, y FROM common JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * c >= 75 * (p.n + q.n - c)),
reach AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.y FROM reach r JOIN links l ON l.x = r.b)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.comp AS component_id, d.doc_id = c.comp AS kept
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id JOIN (SELECT a, min(b) AS comp FROM reach GROUP BY 1) c ON c.a = d.doc_id"""

#: The other operators learn a model, search approximately, or work on token ids:
#: beyond SQL, and held against brute force, round trips and held-out rows in tests/llm.
ORACLE_SQL: dict[str, str] = {"op5_minhash_near_dedup": _NEAR_DUPLICATES}
