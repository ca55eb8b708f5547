"""DuckDB SQL for the operators that SQL can answer; the others are tested against brute force."""

from __future__ import annotations

from skewjoin.llm.decontaminate import EQUAL_SHARE, GAP, ITEM_SHARE, MASKS, MIN_WORDS

JACCARD = r"""
WITH w AS (SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) >= 5 THEN list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS shingle FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS common FROM s x JOIN s y ON x.shingle = y.shingle AND x.doc_id < y.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * common >= 75 * (x.n + y.n - common)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (WITH RECURSIVE r(doc_id, node) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.doc_id, e.b FROM r JOIN e ON r.node = e.a) SELECT doc_id, min(node) AS component_id FROM r GROUP BY doc_id)
SELECT r.doc_id, coalesce(n, 0) AS n_shingles, component_id FROM r LEFT JOIN n ON r.doc_id = n.doc_id
"""


def decontamination() -> str:
    span = len(MASKS[0])
    words = r"list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '')"

    def seeds(table: str, key: str) -> str:
        masks = [f"SELECT {key}, pos, {m} AS mask, concat_ws(' ', {', '.join(f'ws[pos + {k + 1}]' for k in range(span) if mask[k] == '1')}) AS seed FROM places_{table}" for m, mask in enumerate(MASKS)]
        return f"places_{table} AS (SELECT {key}, ws, unnest(range(0, len(ws) - {span - 1})) AS pos FROM words_{table} WHERE len(ws) >= {span}), seeds_{table} AS ({' UNION ALL '.join(masks)})"

    return f"""
WITH words_d AS (SELECT doc_id, {words} AS ws FROM documents), words_b AS (SELECT item_id, {words} AS ws FROM benchmark),
{seeds("d", "doc_id")}, {seeds("b", "item_id")},
hits AS (SELECT DISTINCT doc_id, item_id, d.pos - b.pos AS diag, d.pos AS pos FROM seeds_d d JOIN seeds_b b ON d.mask = b.mask AND d.seed = b.seed),
parted AS (SELECT *, sum(CASE WHEN new THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id, item_id, diag ORDER BY pos) AS part FROM (SELECT *, coalesce(pos - lag(pos) OVER (PARTITION BY doc_id, item_id, diag ORDER BY pos) > {GAP + span}, false) AS new FROM hits) t),
spans AS (SELECT doc_id, item_id, diag, part, min(pos) AS first, max(pos) + {span - 1} AS last FROM parted GROUP BY ALL),
judged AS (SELECT s.doc_id, s.item_id, len(b.ws) AS item_words, last - first + 1 AS n, list_sum(list_transform(range(first, last + 1), lambda i: CASE WHEN d.ws[i + 1] = b.ws[i - diag + 1] THEN 1 ELSE 0 END)) AS same FROM spans s JOIN words_d d ON s.doc_id = d.doc_id JOIN words_b b ON s.item_id = b.item_id),
pairs AS (SELECT doc_id, item_id, max(item_words) AS item_words, sum(same) AS equal_words FROM judged WHERE same >= {EQUAL_SHARE} * n GROUP BY ALL),
bad AS (SELECT * FROM pairs WHERE equal_words >= {MIN_WORDS} OR equal_words >= {ITEM_SHARE} * item_words),
best AS (SELECT *, count(*) OVER (PARTITION BY doc_id) AS n_items, row_number() OVER (PARTITION BY doc_id ORDER BY equal_words DESC, item_id) AS k FROM bad)
SELECT d.doc_id, item_id IS NOT NULL AS contaminated, coalesce(n_items, 0) AS n_items, item_id, CAST(coalesce(equal_words, 0) AS BIGINT) AS equal_words FROM documents d LEFT JOIN (SELECT * FROM best WHERE k = 1) b ON d.doc_id = b.doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_ngram_jaccard": JACCARD, "op6_decontamination": decontamination()}
