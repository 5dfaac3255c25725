"""DuckDB SQL for the contract queries that SQL can express."""

from __future__ import annotations

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_SPACE_WORD = r"[^\x20\x09-\x0D]+"
_ALNUM_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def _words(text: str, pattern: str) -> str:
    return f"regexp_extract_all({text}, '{pattern}')"


EXACT = """
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))"""

REPEATED = f"""
WITH d AS (SELECT doc_id, {_words("coalesce(text, '')", _SPACE_WORD)} AS words FROM documents),
win AS (SELECT doc_id, i, array_to_string(words[i:i + 34], ' ') AS s FROM d, unnest(range(1, len(words) - 33)) t(i)),
again AS (SELECT s FROM win GROUP BY s HAVING count(*) > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 35)) AS i FROM win SEMI JOIN again USING (s)),
flat AS (SELECT doc_id, unnest(words) AS word, unnest(range(1, len(words) + 1)) AS i FROM d),
kept AS (SELECT doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY i) AS text FROM flat ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(words) AS BIGINT) AS n_words, CAST(len(words) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(text, '')) AS kept_sha256
FROM d LEFT JOIN kept ON kept.doc_id = d.doc_id"""

CONTAMINATION = f"""
WITH d AS (SELECT doc_id, {_words(_LOWER, _ALNUM_WORD)} AS words FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, {_words(_LOWER, _ALNUM_WORD)} AS words FROM benchmark),
asked AS (
  SELECT DISTINCT item, n, array_to_string(words[i:i + n - 1], ' ') AS s
  FROM (SELECT item, words, CAST(least(13, len(words)) AS BIGINT) AS n FROM b WHERE len(words) > 0), unnest(range(1, len(words) - n + 2)) t(i)
),
sizes AS (SELECT DISTINCT n FROM asked),
found AS (
  SELECT doc_id, i, n, item FROM (SELECT doc_id, n, i, array_to_string(words[i:i + n - 1], ' ') AS s FROM d, sizes, unnest(range(1, len(words) - n + 2)) t(i)) JOIN asked USING (n, s)
),
hits AS (SELECT doc_id, count(DISTINCT j) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS j FROM found) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS ids FROM (SELECT DISTINCT doc_id, item FROM found) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(words) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256,
  coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(words) AS contaminated
FROM d LEFT JOIN hits ON hits.doc_id = d.doc_id LEFT JOIN items ON items.doc_id = d.doc_id"""

NEAR = f"""
WITH RECURSIVE d AS (SELECT doc_id, {_words(_LOWER, _SPACE_WORD)} AS words FROM documents),
shingle AS (
  SELECT DISTINCT doc_id, hash(s) AS h, s FROM (
    SELECT doc_id, array_to_string(words[i:i + 4], ' ') AS s FROM d, unnest(range(1, len(words) - 3)) t(i)
    UNION ALL SELECT doc_id, array_to_string(words, ' ') FROM d WHERE len(words) BETWEEN 1 AND 4)
),
size AS (SELECT doc_id, count(*) AS n FROM shingle GROUP BY doc_id),
pair AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM shingle a JOIN shingle b ON a.h = b.h AND a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT x, y FROM pair JOIN size p ON p.doc_id = x JOIN size q ON q.doc_id = y WHERE 100 * c >= 75 * (p.n + q.n - c)),
near AS (SELECT x, y FROM link UNION ALL SELECT y, x FROM link),
label(x, l) USING KEY (x) AS (
  SELECT DISTINCT x, x FROM near
  UNION
  SELECT n.y, min(s.l) FROM label s JOIN near n ON s.x = n.x JOIN recurring.label c ON c.x = n.y WHERE s.l < c.l GROUP BY n.y
)
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, coalesce(l, d.doc_id) AS component_id, coalesce(l, d.doc_id) = d.doc_id AS kept
FROM d LEFT JOIN size ON size.doc_id = d.doc_id LEFT JOIN label ON label.x = d.doc_id"""


def oracle_sql() -> dict[str, str]:
    return {"op2_repeated_spans": REPEATED, "op4_exact_dedup": EXACT, "op6_decontamination": CONTAMINATION, "op8_near_duplicates": NEAR}
