"""DuckDB SQL for those queries of this subpackage that SQL can express."""


WARC = """
WITH rows AS (
  SELECT page_id, coalesce(html, '') AS html, strlen(coalesce(html, '')) AS n FROM pages
), hashed AS (
  SELECT page_id, n, sha1(html) AS digest,
         CASE WHEN n >= 1000 THEN max(page_id) OVER (PARTITION BY html) END AS holder
  FROM rows
)
SELECT page_id, n AS payload_bytes, digest AS payload_digest,
       CASE WHEN holder IS NOT NULL AND holder <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN holder <> page_id THEN holder END AS refers_to
FROM hashed
"""


_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

DECONTAMINATION = f"""
WITH d AS (
  SELECT doc_id, {_WORDS} AS w FROM documents
), b AS (
  SELECT item_id, w, least(10, len(w)) AS k FROM (SELECT item_id, {_WORDS} AS w FROM benchmark) WHERE len(w) > 0
), known AS (
  SELECT item_id, k, array_to_string(w[i : i + k - 1], ' ') AS gram FROM b, unnest(range(1, len(w) - k + 2)) t(i)
), hit AS (
  SELECT DISTINCT g.doc_id, g.i, g.k, known.item_id
  FROM (SELECT doc_id, i, k, array_to_string(w[i : i + k - 1], ' ') AS gram FROM d, (SELECT DISTINCT k FROM known), unnest(range(1, len(w) - k + 2)) t(i)) g
  JOIN known ON g.k = known.k AND g.gram = known.gram
), n AS (
  SELECT doc_id, count(DISTINCT p) AS n_hit FROM hit, unnest(range(i, i + k)) t(p) GROUP BY doc_id
), items AS (
  SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS listed FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM hit) GROUP BY doc_id
)
SELECT doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
       sha256(coalesce(listed, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN items USING (doc_id)
"""

NGRAM_JACCARD = f"""
WITH RECURSIVE d AS (
  SELECT doc_id, {_WORDS} AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, array_to_string(w[i : i + least(5, len(w)) - 1], ' ') AS gram FROM d, unnest(range(1, len(w) - least(5, len(w)) + 2)) t(i) WHERE len(w) > 0
), n AS (
  SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), pairs AS (
  SELECT a, b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.gram = y.gram AND x.doc_id <> y.doc_id GROUP BY 1, 2)
  JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE c >= 0.8 * (p.n + q.n - c)
), reach AS (
  SELECT a, b FROM pairs UNION SELECT reach.a, pairs.b FROM reach JOIN pairs ON reach.b = pairs.a
), class AS (
  SELECT a AS doc_id, min(b) AS least_id FROM reach GROUP BY a
), links AS (
  SELECT a AS doc_id, count(*) AS n_links FROM pairs GROUP BY a
)
SELECT doc_id, CASE WHEN len(w) > 0 THEN min(doc_id) OVER (PARTITION BY w) ELSE doc_id END AS rep_id,
       least(doc_id, coalesce(least_id, doc_id)) AS class_id, coalesce(n_links, 0) AS n_links
FROM d LEFT JOIN class USING (doc_id) LEFT JOIN links USING (doc_id)
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_decontamination": DECONTAMINATION, "op2_ngram_jaccard": NGRAM_JACCARD, "op9_warc": WARC}
