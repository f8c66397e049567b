"""DuckDB SQL of the queries that SQL can express."""

from __future__ import annotations

URLS = r"""
WITH parts AS (
  SELECT page_id,
    CASE WHEN url IS NULL OR strpos(url, '://') = 0 THEN '' ELSE substr(url, strpos(url, '://') + 3) END AS rest
  FROM pages
), split AS (
  SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM parts
), keyed AS (
  SELECT *, CASE WHEN host <> '' THEN regexp_replace(host, '^(www\.|m\.)', '') || regexp_replace(path, '/+$', '') END AS k FROM split
), listed AS (SELECT DISTINCT k FROM keyed WHERE page_id % 100 = 0 AND k IS NOT NULL),
rules(rhost, rpath, rverdict) AS (
  VALUES ('org', '/', 'allow'), ('example.org', '/es/', 'block'), ('example.org', '/en/1', 'block'), ('com', '/fr/', 'allow'), ('com', '/de/', 'block')
), judged AS (
  SELECT page_id, host, path, k,
    (SELECT max_by({'rule': rhost || rpath, 'verdict': rverdict}, length(rhost || rpath)) FROM rules
      WHERE (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath)) AS hit
  FROM keyed
)
SELECT page_id, host, path, hit.rule AS rule, coalesce(hit.verdict, CASE WHEN listed.k IS NULL THEN 'allow' ELSE 'block' END) AS verdict,
  listed.k IS NOT NULL AS listed
FROM judged LEFT JOIN listed ON judged.k = listed.k
"""

CHAT = r"""
WITH said AS (
  SELECT conv_id, turn, role, text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'
), clean AS (
  SELECT conv_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS n,
    coalesce(role, '') AS role, coalesce(text, '') AS text FROM said
), marked AS (
  SELECT *,
    regexp_replace(replace(role, '␛', '␛␛'), '(<)(\||s>|/s>|<SYS>>|</SYS>>)|(\[)(INST\]|/INST\])', '\1\3␛\2\4', 'g') AS erole,
    regexp_replace(replace(text, '␛', '␛␛'), '(<)(\||s>|/s>|<SYS>>|</SYS>>)|(\[)(INST\]|/INST\])', '\1\3␛\2\4', 'g') AS etext
  FROM clean
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY n)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY n), '')) AS loss_sha256,
  CAST(sum(length('<|turn|>' || length(erole) || ':' || erole || chr(10) || etext || '<|end|>' || chr(10))) AS BIGINT) AS formatted_chars
FROM marked GROUP BY conv_id
"""

MIX = r"""
WITH sizes AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
    md5('17:' || coalesce(CAST(doc_id AS VARCHAR), 'null:' || coalesce(text, ''))) AS draw
  FROM documents
), per AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, count(*) AS n_docs FROM sizes GROUP BY source
), weighed AS (
  SELECT *, [5, 2, 1][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS w, 3 * source_size AS cap FROM per
), level AS (
  SELECT *, CAST(sum(source_size) OVER () AS BIGINT) AS total,
    CAST(coalesce(sum(cap) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before,
    CAST(sum(w) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS BIGINT) AS open
  FROM weighed
), capped AS (SELECT *, cap * open <= w * (total - before) AS full_up FROM level),
targets AS (
  SELECT source, source_size, n_docs, total,
    CASE WHEN full_up THEN CAST(cap AS DOUBLE)
      ELSE CAST(w * (total - CAST(sum(CASE WHEN full_up THEN cap ELSE 0 END) OVER () AS BIGINT)) AS DOUBLE)
        / CAST(sum(CASE WHEN full_up THEN 0 ELSE w END) OVER () AS BIGINT) END AS target
  FROM capped
), source_quotients AS (
  SELECT t.source, j, row_number() OVER (ORDER BY target / (2 * j - 1) DESC, t.source NULLS LAST, j) AS place,
    CAST(floor(total / 16 + 0.5) AS BIGINT) AS seats
  FROM targets t, LATERAL (SELECT unnest(generate_series(1, CAST(ceil(target / 16) AS BIGINT) + 2)) AS j) WHERE target > 0
), source_blocks AS (SELECT source, count(*) AS blocks FROM source_quotients WHERE place <= seats GROUP BY source),
dealt AS (
  SELECT s.*, t.source_size, t.target, coalesce(b.blocks, 0) AS blocks,
    CAST(('0x' || substr(draw, 1, 8)) AS BIGINT) % CAST(ceil(t.n_docs / 2000) AS BIGINT) AS shard
  FROM sizes s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source LEFT JOIN source_blocks b ON s.source IS NOT DISTINCT FROM b.source
), shards AS (
  SELECT source, shard, CAST(sum(size) AS BIGINT) AS shard_size, any_value(blocks) AS blocks FROM dealt GROUP BY source, shard
), shard_quotients AS (
  SELECT source, shard, blocks, row_number() OVER (PARTITION BY source ORDER BY CAST(shard_size AS DOUBLE) / (2 * j - 1) DESC, shard, j) AS place
  FROM shards, LATERAL (SELECT unnest(generate_series(1, blocks)) AS j) WHERE shard_size > 0
), shard_blocks AS (SELECT source, shard, count(*) AS quota FROM shard_quotients WHERE place <= blocks GROUP BY source, shard),
placed AS (
  SELECT d.*, h.shard_size, coalesce(q.quota, 0) AS quota,
    CAST(coalesce(sum(size) OVER (PARTITION BY d.source, d.shard ORDER BY draw, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before
  FROM dealt d JOIN shards h ON d.source IS NOT DISTINCT FROM h.source AND d.shard = h.shard
  LEFT JOIN shard_blocks q ON d.source IS NOT DISTINCT FROM q.source AND d.shard = q.shard
), worded AS (SELECT *, least(quota * 16, shard_size * 3) AS words FROM placed),
rounded AS (SELECT *, CASE WHEN shard_size > 0 THEN words // shard_size ELSE 0 END AS rounds FROM worded)
SELECT doc_id, source, size, source_size, target, shard, quota,
  CAST(rounds * size + greatest(0, least(size, words - rounds * shard_size - before)) AS BIGINT) AS taken
FROM rounded
"""

QUALITY = r"""
WITH docs AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
w AS MATERIALIZED (SELECT rid, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS ws FROM docs),
g AS (SELECT rid, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS t FROM w, LATERAL (SELECT unnest(generate_series(1, len(ws) - 2)) AS i)),
often AS (SELECT rid, t FROM g GROUP BY rid, t HAVING count(*) > 1),
covered AS (SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest([i, i + 1, i + 2]) AS p FROM g JOIN often USING (rid, t)) GROUP BY rid),
lines AS (SELECT rid, count(*) - count(DISTINCT line) AS dup FROM (SELECT rid, unnest(string_split(text, chr(10))) AS line FROM docs) WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY rid),
all_ AS (
  SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(length(array_to_string(ws, '')) AS BIGINT) AS word_chars,
    CAST(len(regexp_extract_all(text, '[#*$%&|<>]')) AS BIGINT) AS n_symbols, CAST(coalesce(dup, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(n, 0) AS BIGINT) AS n_repeat_words
  FROM docs JOIN w USING (rid) LEFT JOIN covered USING (rid) LEFT JOIN lines USING (rid))
SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM all_
"""
