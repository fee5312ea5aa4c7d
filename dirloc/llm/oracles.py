"""DuckDB SQL for the queries that SQL can express, written from their definitions."""

from __future__ import annotations

_WORDS = "regexp_extract_all(coalesce(text, ''), '[^ \\t-\\r]+')"

#: Measures by windows as strings; the hosts' rates with the prior by moments.
_QUALITY = f"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, source, coalesce(text, '') AS text, {_WORDS} AS w FROM documents),
g AS (SELECT rid, i, array_to_string(w[i:i+4], ' ') AS g FROM (SELECT rid, w, unnest(range(1, len(w) - 3)) AS i FROM d WHERE len(w) >= 5)),
r AS (SELECT rid, i FROM g JOIN (SELECT rid, g FROM g GROUP BY ALL HAVING count(*) > 1) USING (rid, g)),
c AS (SELECT rid, count(DISTINCT i + k) AS n FROM r, (SELECT unnest(range(0, 5)) AS k) GROUP BY rid),
l AS (SELECT rid, count(*) - count(DISTINCT x) AS n FROM (SELECT rid, unnest(string_split(text, chr(10))) AS x FROM d) WHERE regexp_matches(x, '[^ \\t-\\r]') GROUP BY rid),
m AS (SELECT doc_id, source, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars, length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols,
  coalesce(l.n, 0) AS n_dup_lines, coalesce(c.n, 0) AS n_repeat_words FROM d LEFT JOIN c USING (rid) LEFT JOIN l USING (rid)),
f AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM m),
h AS (SELECT source, count(*) AS n, count(*) FILTER (base_failed) AS k FROM f GROUP BY source),
s AS (SELECT sum(n)::DOUBLE AS n, sum(k)::DOUBLE / sum(n) AS p, sum(k::DOUBLE * k / n) / sum(n) AS pp, count(*) AS hosts FROM h),
v AS (SELECT p, p * (1 - p) AS coin, pp - p * p - p * (1 - p) * hosts / n AS excess FROM s),
t AS (SELECT p, CASE WHEN excess > 0 THEN least(greatest(coin / excess - 1, 2), 1e6) ELSE 1e6 END AS w FROM v)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND (k + p * w) / (n + w) <= 0.5 AS kept, round((k + p * w) / (n + w), 6) AS host_rate
FROM f JOIN h ON f.source IS NOT DISTINCT FROM h.source, t"""

#: Windows as strings, each with the least id that has it.
_SUBSTRINGS = f"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, {_WORDS} AS w FROM documents),
g AS (SELECT rid, doc_id, i, md5(array_to_string(w[i:i+49], ' ')) AS g FROM (SELECT rid, doc_id, w, unnest(range(1, len(w) - 48)) AS i FROM d WHERE len(w) >= 50)),
o AS (SELECT g, min(doc_id) AS first FROM g GROUP BY g HAVING min(doc_id) < max(doc_id)),
x AS (SELECT DISTINCT rid, i + k AS i FROM g JOIN o USING (g), (SELECT unnest(range(0, 50)) AS k) WHERE first < doc_id),
e AS (SELECT rid, i, w[i] AS word FROM (SELECT rid, w, unnest(range(1, len(w) + 1)) AS i FROM d)),
k AS (SELECT rid, string_agg(word, ' ' ORDER BY i) AS kept, count(*) AS n FROM e ANTI JOIN x USING (rid, i) GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN k USING (rid)"""

_NEAREST = """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, v.vec_id, list_dot_product(q.e, v.e)::BIGINT AS score FROM v q JOIN v ON q.vec_id <> v.vec_id WHERE q.vec_id % 50 = 0)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5"""

#: Targets level by level; each source's axis as one running sum, of which three turns are cut off at the target.
_MIXING = f"""WITH RECURSIVE d AS (SELECT row_number() OVER () AS rid, doc_id, source, len({_WORDS})::BIGINT AS size, ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, 1.0::DOUBLE + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 AS w FROM d GROUP BY source),
open(n, source, left_over, capped) AS (SELECT 0, source, (SELECT sum(source_size) FROM s)::DOUBLE, false FROM s
  UNION ALL SELECT n + 1, source, left_over - sum(CASE WHEN over THEN 3.0::DOUBLE * source_size ELSE 0 END) OVER (), over FROM
  (SELECT n, source, left_over, source_size, left_over * w / sum(w) OVER () > 3 * source_size AS over, bool_or(left_over * w / lag_w > 3 * source_size) OVER () AS more FROM
    (SELECT o.n, o.source, o.left_over, s.source_size, s.w, sum(s.w) OVER () AS lag_w FROM open o JOIN s ON o.source IS NOT DISTINCT FROM s.source WHERE NOT o.capped)) WHERE more),
r AS (SELECT source, max(n) AS n, bool_or(capped) AS capped, arg_max(left_over, n) AS left_over FROM open GROUP BY source),
e AS (SELECT sum(w) AS w, max(left_over) AS left_over FROM (SELECT s.w, r.left_over FROM r JOIN s ON r.source IS NOT DISTINCT FROM s.source WHERE NOT r.capped)),
t AS (SELECT s.source, s.source_size, CASE WHEN r.capped THEN 3.0::DOUBLE * s.source_size ELSE e.left_over / e.w * s.w END AS target FROM s JOIN r ON r.source IS NOT DISTINCT FROM s.source, e),
a AS (SELECT d.doc_id, size, source_size, target, least(round(target)::BIGINT, 3 * source_size) AS quota, (sum(size) OVER (PARTITION BY d.source ORDER BY h, doc_id, size, rid) - size)::BIGINT AS place FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target, (greatest(0, least(size, quota - place)) + greatest(0, least(size, quota - place - source_size)) + greatest(0, least(size, quota - place - 2 * source_size)))::BIGINT AS taken FROM a"""

ORACLES: dict[str, str] = {"op1_quality_rules": _QUALITY, "op5_substrings": _SUBSTRINGS, "op7_mixing": _MIXING, "op8_nearest": _NEAREST}
