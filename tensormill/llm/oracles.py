"""DuckDB SQL for those queries that SQL can express."""

OP1 = """
WITH captured AS (
  SELECT page_id, coalesce(html, '') AS body, sha1(coalesce(html, '')) AS hexed FROM pages
), chars AS (
  SELECT page_id, body, hexed,
    list_transform(range(32), lambda i:
      substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
        1 + (CAST('0x' || substr(hexed, CAST(1 + 5 * (i // 4) AS BIGINT), 5) AS INTEGER) // CAST(power(32, 3 - i % 4) AS INTEGER)) % 32, 1)) AS letters
  FROM captured
), topped AS (
  SELECT page_id, body, array_to_string(letters, '') AS digest, max(page_id) OVER (PARTITION BY hexed) AS top FROM chars
)
SELECT page_id, CAST(octet_length(encode(body)) AS BIGINT) AS payload_bytes, digest AS payload_digest,
  CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id = top THEN NULL ELSE top END AS refers_to
FROM topped
"""

OP2 = r"""
WITH doc_words AS (
  SELECT row_number() OVER () AS row_no, doc_id,
    regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM documents
), item_words AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM benchmark
), item_windows AS (
  SELECT item_id, least(len(w), 10) AS size,
    unnest(list_transform(range(1, len(w) - least(len(w), 10) + 2), lambda s: array_to_string(list_slice(w, s, s + least(len(w), 10) - 1), ' '))) AS span
  FROM item_words WHERE len(w) > 0
), sizes AS (
  SELECT DISTINCT size FROM item_windows
), doc_windows AS (
  SELECT row_no, size, unnest(range(1, len(w) - size + 2)) AS s, w FROM doc_words, sizes WHERE len(w) >= size
), hits AS (
  SELECT row_no, s, d.size, item_id FROM (SELECT row_no, s, size, array_to_string(list_slice(w, s, s + size - 1), ' ') AS span FROM doc_windows) d
  JOIN item_windows i ON i.size = d.size AND i.span = d.span
), hit_words AS (
  SELECT row_no, count(DISTINCT place) AS n_hit FROM (SELECT row_no, unnest(range(s, s + size)) AS place FROM hits) GROUP BY row_no
), hit_items AS (
  SELECT row_no, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items
  FROM (SELECT DISTINCT row_no, CAST(item_id AS VARCHAR) AS item FROM hits WHERE item_id IS NOT NULL) GROUP BY row_no
)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
  CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM doc_words LEFT JOIN hit_words USING (row_no) LEFT JOIN hit_items USING (row_no)
"""

ORACLES = {"op1_warc_revisits": OP1, "op2_decontamination": OP2}
