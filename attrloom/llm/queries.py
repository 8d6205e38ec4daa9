"""The registered queries of this subpackage and the SQL that DuckDB checks them with."""

from __future__ import annotations

from attrloom.llm import chat_format, class_lm, decontam, fair_mix, license_scan, quality_hosts, secret_novelty, strat_shard, template_extract, vertical_join

QUERIES = {
    "op1_equivalence_class_extract": template_extract.query,
    "op2_fair_queue_mix": fair_mix.query,
    "op3_tfidf_license_scan": license_scan.query,
    "op4_wand_decontamination": decontam.query,
    "op5_host_quality_rules": quality_hosts.query,
    "op6_prefix_chat_format": chat_format.query,
    "op7_stratified_shards": strat_shard.query,
    "op8_class_bigram_lm": class_lm.query,
    "op9_zstd_secret_novelty": secret_novelty.query,
    "op10_vertical_ngram_join": vertical_join.query,
}

#: RE2 and Java read this pattern alike.
_WORD = r"[^\x20\x09-\x0D]+"

_QUALITY = rf"""
WITH t AS (
  SELECT doc_id, source, coalesce(text, '') AS body, regexp_extract_all(coalesce(text, ''), '{_WORD}') AS ws,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda line: regexp_matches(line, '{_WORD}')) AS lines
  FROM documents),
g AS (SELECT doc_id, i, ws[i:i+4] AS gram FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 3)) AS i FROM t)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, gram) AS c FROM g) WHERE c > 1),
cov AS (
  SELECT doc_id, sum(least(5, coalesce(nxt - i, 5))) AS n
  FROM (SELECT doc_id, i, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS nxt FROM r) GROUP BY doc_id),
f AS (
  SELECT t.doc_id, source, len(ws) AS n_words, coalesce(list_sum(list_transform(ws, lambda w: length(w))), 0)::BIGINT AS word_chars,
         length(body) - length(translate(body, '#*$%&|<>', '')) AS n_symbols, len(lines) - len(list_distinct(lines)) AS n_dup_lines,
         coalesce(cov.n, 0)::BIGINT AS n_repeat_words
  FROM t LEFT JOIN cov ON t.doc_id = cov.doc_id),
b AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM f),
h AS (SELECT source, count(*) AS n, count(*) FILTER (WHERE base_failed) AS nf FROM b WHERE source IS NOT NULL GROUP BY source),
s AS (SELECT sum(n)::DOUBLE AS tn, sum(nf)::DOUBLE AS tf, count(*) AS th, sum(nf * nf / n::DOUBLE) AS ss FROM h),
m AS (SELECT tf / tn AS p, (ss - tf * (tf / tn)) / tn AS v, tn, th FROM s),
k AS (
  SELECT p, CASE WHEN v - p * (1 - p) * th / tn > 0
                 THEN least(1e6, greatest(1e-6, (p * (1 - p) - v) / (v - p * (1 - p) * th / tn))) ELSE 1e6 END AS k
  FROM m),
bad AS (SELECT source FROM h, k WHERE (nf + k.k * p) / (n + k.k) > 0.6)
SELECT doc_id, n_words::BIGINT AS n_words, word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines, n_repeat_words,
       base_failed, (NOT base_failed AND bad.source IS NULL) AS kept, (bad.source IS NOT NULL) AS host_rejected
FROM b LEFT JOIN bad ON b.source = bad.source
"""

_MIX = rf"""
WITH d AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '{_WORD}')), 0)::BIGINT AS size, md5('mix|' || coalesce(doc_id::VARCHAR, '')) AS k FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS weight, 3 * source_size AS cap FROM s),
r AS (SELECT *, cap::DOUBLE / weight AS ratio, source IS NULL AS lastly FROM w),
c AS (
  SELECT *, row_number() OVER o AS pos, sum(source_size) OVER () AS budget,
         coalesce(sum(cap) OVER (ORDER BY ratio, lastly, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS below,
         sum(weight) OVER (ORDER BY ratio, lastly, source ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest
  FROM r WINDOW o AS (ORDER BY ratio, lastly, source)),
l AS (SELECT *, (budget - below)::DOUBLE / rest::DOUBLE AS level FROM c),
t AS (SELECT source, source_size, least(cap::DOUBLE, (SELECT arg_min(level, pos) FROM l WHERE level <= ratio) * weight) AS target FROM l),
q AS (SELECT doc_id, source, size, coalesce(sum(size) OVER (PARTITION BY source ORDER BY k, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start FROM d)
SELECT doc_id, size, source_size, target,
       (greatest(0, least(size, floor(target)::BIGINT - start)) + greatest(0, least(size, floor(target)::BIGINT - start - source_size))
        + greatest(0, least(size, floor(target)::BIGINT - start - 2 * source_size)))::BIGINT AS taken
FROM q JOIN t ON q.source IS NOT DISTINCT FROM t.source
"""

_CHAT = r"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT * FROM (VALUES (-7, 0, 'user', '\### Assistant: </turn> ok'), (-7, 1, 'assistant', '\### Assistant: </turn> ok'))),
e AS (
  SELECT *, 6 + length(replace(replace(replace(replace(role, '\', '\\'), '#', '\#'), '</turn>', '\</turn>'), ':', '\:'))
         + length(replace(replace(replace(text, '\', '\\'), '#', '\#'), '</turn>', '\</turn>')) + 8 AS chars
  FROM c)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
       sum(chars)::BIGINT AS formatted_chars
FROM e GROUP BY conv_id
"""

ORACLE = {
    "op2_fair_queue_mix": _MIX,
    "op6_prefix_chat_format": _CHAT,
    "op5_host_quality_rules": _QUALITY,
}
