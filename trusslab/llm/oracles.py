"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

from trusslab.llm.chat_format import BUDGET, HISTORY, TURN_TOKENS
from trusslab.llm.sharding import MULTIPLIER
from trusslab.llm.shared import WORD

STRIDE = max(BUDGET - HISTORY, BUDGET // 4)

SHARDING = f"""
WITH RECURSIVE d AS (
  SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text FROM documents
), walk(r, k, b, j) AS (
  SELECT r, CASE WHEN doc_id < 0 THEN doc_id::HUGEINT + 18446744073709551616 ELSE doc_id::HUGEINT END, -1::BIGINT, 0::BIGINT FROM d
  UNION ALL
  SELECT r, (k * {MULTIPLIER}::HUGEINT + 1) % 18446744073709551616, j,
         CAST(floor((j + 1)::DOUBLE * (2147483648.0::DOUBLE / (((k * {MULTIPLIER}::HUGEINT + 1) % 18446744073709551616) // 8589934592 + 1)::DOUBLE)) AS BIGINT)
  FROM walk WHERE j < 25
), placed AS (
  SELECT r, max(b) FILTER (b < 24) AS shard, max(b) AS grown FROM walk GROUP BY r
), table256 AS (
  WITH RECURSIVE t(i, s, c) AS (
    SELECT i, 0, i::BIGINT FROM range(256) x(i)
    UNION ALL
    SELECT i, s + 1, CASE WHEN c % 2 = 1 THEN xor(3988292384::BIGINT, c // 2) ELSE c // 2 END FROM t WHERE s < 8
  ) SELECT list(c ORDER BY i) AS t FROM t WHERE s = 8
), bytes AS (
  SELECT r, octet_length(encode(text)) AS n, hex(encode(text)) AS h FROM d
), summed AS (
  SELECT r, n, xor(list_reduce(list_prepend(4294967295::BIGINT, list_transform(range(n), lambda i: CAST('0x' || substr(h, 2 * i + 1, 2) AS BIGINT))),
         lambda a, x: xor(t[(xor(a, x) % 256) + 1], a // 256)), 4294967295::BIGINT) AS crc FROM bytes, table256
)
SELECT doc_id, (n + 8)::BIGINT AS size, crc::BIGINT AS text_crc32, 'key' AS law, shard::INTEGER AS shard,
       (row_number() OVER (PARTITION BY shard ORDER BY doc_id % 17, doc_id, crc, n) - 1)::BIGINT AS slot, grown::INTEGER AS grown_shard
FROM d JOIN placed USING (r) JOIN summed USING (r)
"""

MIXTURE = f"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{WORD}'))::BIGINT AS size FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size, [5, 2, 1][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS w FROM d GROUP BY source
), l AS (
  SELECT *, 3 * source_size AS cap, (3 * source_size)::DOUBLE / w AS ratio FROM s
), v AS (
  SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
            / (sum(w) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level,
         row_number() OVER (ORDER BY ratio, source NULLS LAST) AS place FROM l
), t AS (
  SELECT source, source_size, least(cap::DOUBLE, w * coalesce((SELECT arg_min(level, place) FROM v WHERE level <= ratio), 0.0)) AS target FROM v
), b AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(floor(target) / source_size) AS BIGINT) ELSE 0 END AS epochs FROM t
), o AS (
  SELECT d.*, b.source_size, target, epochs, coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY md5('7:' || coalesce(doc_id::VARCHAR, 'null')), doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
  FROM d JOIN b ON d.source IS NOT DISTINCT FROM b.source
)
SELECT doc_id, size, source_size, target, (epochs * size + greatest(0, least(size, CAST(floor(target) AS BIGINT) - epochs * source_size - start)))::BIGINT AS taken FROM o
"""

CHAT = rf"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')
), p AS (
  SELECT *, row_number() OVER w AS nth, coalesce(sum(len(regexp_extract_all(text, '{WORD}')) + {TURN_TOKENS}) OVER (PARTITION BY conv_id ORDER BY turn, role, text ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
    length(regexp_replace(text, '([<\[])(\\*)(/?s>|/?INST\]|</?SYS>>)', '\1\\\2\3', 'g')) + length(regexp_replace(role, '([<\[])(\\*)(/?s>|/?INST\]|</?SYS>>)', '\1\\\2\3', 'g')) + 22 AS chars
  FROM c WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)
), q AS (SELECT *, before // {STRIDE} AS span, before = 0 AND role = 'system' AS kept FROM p
), s AS (
  SELECT conv_id, span, min(before) AS start, lead(min(before)) OVER (PARTITION BY conv_id ORDER BY span) AS next_start FROM q GROUP BY conv_id, span
), z AS (
  SELECT q.conv_id, chars * (1 + CASE WHEN kept THEN (SELECT count(*) FROM s x WHERE x.conv_id IS NOT DISTINCT FROM q.conv_id AND x.span > 0)
    WHEN coalesce(next_start - before <= {HISTORY}, false) THEN 1 ELSE 0 END) AS chars, nth, role, text
  FROM q JOIN s ON q.conv_id IS NOT DISTINCT FROM s.conv_id AND q.span = s.span
)
SELECT conv_id, count(*)::BIGINT AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY nth)) AS turns_sha256,
  length(coalesce(string_agg(text, '' ORDER BY nth) FILTER (role = 'assistant'), ''))::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY nth) FILTER (role = 'assistant'), '')) AS loss_sha256, sum(chars)::BIGINT AS formatted_chars
FROM z GROUP BY conv_id
"""


def oracles() -> dict[str, str]:
    return {"op1_sharding": SHARDING, "op3_mixture": MIXTURE, "op5_chat_format": CHAT}
