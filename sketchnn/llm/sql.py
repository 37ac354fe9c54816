"""DuckDB SQL for the queries of this subpackage that SQL can express."""

from __future__ import annotations

ORACLES: dict[str, str] = {}

ORACLES["op6_mixing"] = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source COLLATE "C" NULLS LAST) AS r FROM d GROUP BY source
), w AS (SELECT *, ((r - 1) % 3 + 1)::BIGINT AS weight, source_size * 3 AS cap FROM s),
o AS (
  SELECT *, sum(source_size) OVER () AS budget, sum(weight) OVER () AS weights,
    coalesce(sum(cap) OVER before, 0) AS cap_before, coalesce(sum(weight) OVER before, 0) AS weight_before,
    row_number() OVER (ORDER BY source_size / weight, r) AS place
  FROM w WINDOW before AS (ORDER BY source_size / weight, r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), f AS (
  SELECT *, place < coalesce((SELECT min(place) FROM o WHERE NOT (cap::HUGEINT * (weights - weight_before) < (budget - cap_before) * weight)), 1000000000) AS inside FROM o
), l AS (
  SELECT *, coalesce(sum(cap) FILTER (inside) OVER (), 0) AS taken, coalesce(sum(weight) FILTER (inside) OVER (), 0) AS used FROM f
), t AS (
  SELECT source, source_size,
    CASE WHEN inside THEN cap::DOUBLE ELSE least(((budget - taken) * weight)::DOUBLE / (weights - used)::DOUBLE, cap::DOUBLE) END AS target FROM l
), e AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS whole FROM t
), h AS (
  SELECT d.doc_id, d.size, e.source_size, e.target, e.whole, greatest(0.0, e.target - (e.whole * e.source_size)::DOUBLE) AS rest,
    d.source, md5('7:' || coalesce(d.doc_id::VARCHAR, 'null') || ':' || d.size) AS mark
  FROM d JOIN e ON d.source IS NOT DISTINCT FROM e.source
), c AS (
  SELECT *, sum(size) OVER (PARTITION BY source ORDER BY mark) - sum(size) OVER (PARTITION BY source, mark) + size * (row_number() OVER (PARTITION BY source, mark) - 1) AS start FROM h
)
SELECT doc_id, size, source_size, target, (size * (whole + CASE WHEN start < rest THEN 1 ELSE 0 END))::BIGINT AS taken FROM c
"""

ORACLES["op2_sharding"] = r"""
WITH RECURSIVE d AS (
  SELECT row_number() OVER () AS row, doc_id, text, (coalesce(strlen(text), 0) + 1)::BIGINT AS size FROM documents
), polynomial AS (
  SELECT list(list_reduce(list_prepend(i, range(8)), lambda c, k: CASE WHEN c & 1 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END) ORDER BY i) AS step FROM (SELECT unnest(range(256)) AS i)
), crc AS (
  SELECT d.row, CASE WHEN text IS NULL THEN NULL WHEN text = '' THEN 0 ELSE
    xor(4294967295, list_reduce(list_prepend(4294967295::BIGINT, list_transform(regexp_extract_all(hex(encode(text)), '..'), lambda x: ('0x' || x)::BIGINT)),
      lambda c, b: xor(c >> 8, step[(xor(c, b) & 255) + 1]))) END::BIGINT AS text_crc32
  FROM d, polynomial
), j AS (
  SELECT row, (coalesce(doc_id, 42)::HUGEINT + 18446744073709551616) % 18446744073709551616 AS k, 0::BIGINT AS here, 0::BIGINT AS at8, 0::BIGINT AS at9, 0 AS n FROM d
  UNION ALL
  SELECT row, k2, floor((here + 1) * (2147483648.0::DOUBLE / ((k2 >> 33) + 1)::DOUBLE))::BIGINT, CASE WHEN here < 8 THEN here ELSE at8 END, here, n + 1
  FROM (SELECT *, (k * 2862933555777941757 + 1) % 18446744073709551616 AS k2 FROM j WHERE here <= 8)
), p AS (SELECT row, at8, at9 FROM j WHERE here > 8)
SELECT doc_id, size, text_crc32, 'key' AS law, at8::INT AS shard, at9::INT AS grown_shard,
  row_number() OVER (PARTITION BY at8 ORDER BY md5(coalesce(doc_id::VARCHAR, 'null') || ':' || size || ':' || coalesce(text_crc32::VARCHAR, 'null'))) - 1 AS slot
FROM d JOIN crc USING (row) JOIN p USING (row)
"""

ORACLES["op5_decontamination"] = r"""
WITH d AS (
  SELECT row_number() OVER () AS row, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), bw AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[i : i + least(10, len(w)) - 1], ' ') AS phrase
  FROM (SELECT item_id, w, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS i FROM b WHERE len(w) > 0)
), dw AS (
  SELECT row, i, n, array_to_string(w[i : i + n - 1], ' ') AS phrase
  FROM (SELECT row, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM bw) WHERE len(w) >= n)
), m AS (SELECT row, i, n, item_id FROM dw JOIN bw USING (n, phrase)
), h AS (SELECT row, count(DISTINCT p) AS n_hit FROM (SELECT row, unnest(range(i, i + n)) AS p FROM m) GROUP BY row
), t AS (SELECT row, count(*) AS n_items, string_agg(id, ',' ORDER BY id COLLATE "C") AS ids FROM (SELECT DISTINCT row, item_id::VARCHAR AS id FROM m) GROUP BY row)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN h USING (row) LEFT JOIN t USING (row)
"""

ORACLES["op8_topk"] = r"""
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 20 = 0
)
SELECT query_id, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id))::INT AS rank, vec_id, score FROM s
QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 20
"""

ORACLES["op1_warc"] = r"""
WITH p AS (SELECT page_id, url, coalesce(html, '') AS html FROM pages),
s AS (SELECT html, max(page_id) AS keeper, sha1(html) AS hex FROM p GROUP BY html),
b AS (
  SELECT html, keeper, array_to_string(list_transform(range(32), lambda i:
    substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (((('0x' || substr(hex, (i // 4) * 5 + 1, 5))::BIGINT >> (15 - 5 * (i % 4))) & 31) + 1)::BIGINT, 1)), '') AS digest FROM s
)
SELECT page_id, strlen(p.html)::BIGINT AS payload_bytes, digest AS payload_digest,
  CASE WHEN page_id IS NOT DISTINCT FROM keeper THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id IS NOT DISTINCT FROM keeper THEN NULL ELSE keeper END AS refers_to,
  CASE WHEN page_id IS DISTINCT FROM keeper THEN 1 ELSE greatest(1, (32767 + 87 + strlen(p.html) + CASE WHEN strlen(p.html) = 0 THEN 0 ELSE
    (strlen(p.html) // 4096) * 8 + CASE WHEN strlen(p.html) % 4096 > 0 THEN 4 + length(to_hex(strlen(p.html) % 4096)) ELSE 0 END END + 5) // 32768) END::INT AS segments,
  'ok' AS status
FROM p JOIN b USING (html)
"""
