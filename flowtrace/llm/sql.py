"""The questions of those registered queries that SQL can say, for comparison: whole tables, no method."""

from __future__ import annotations

#: One row a word of the whole text, in order; texts go by a number of their own, since ids may repeat.
_WORDS = """d AS (SELECT row_number() OVER () rid, doc_id, regexp_extract_all({text}, '[^\\x20\\x09-\\x0D]+') w FROM documents),
x AS (SELECT rid, unnest(w) word, unnest(range(1, len(w) + 1)) i, len(w) n FROM d)"""

#: Runs of removed places from the windows' starts p, each of {length} places, and what is left before, between and after them.
_RUNS = """first AS (SELECT rid, p, p > coalesce(lag(p) OVER (PARTITION BY rid ORDER BY p) + {length}, -1) AS fresh FROM hit),
run AS (SELECT rid, min(p) a, max(p) + {length} b FROM (SELECT rid, p, sum(fresh::INT) OVER (PARTITION BY rid ORDER BY p) g FROM first) GROUP BY rid, g),
gone AS (SELECT rid, count(*) n_spans, CAST(sum(b - a) AS BIGINT) n_removed FROM run GROUP BY rid)"""

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

JACCARD = f"""WITH RECURSIVE {_WORDS.format(text=_LOWER)},
five AS (SELECT rid, i, n, word || ' ' || lead(word, 1) OVER o || ' ' || lead(word, 2) OVER o || ' ' || lead(word, 3) OVER o || ' ' || lead(word, 4) OVER o s FROM x WINDOW o AS (PARTITION BY rid ORDER BY i)),
s AS MATERIALIZED (SELECT DISTINCT rid, s FROM five WHERE i <= n - 4 UNION SELECT rid, string_agg(word, ' ' ORDER BY i) FROM x WHERE n < 5 GROUP BY rid),
size AS MATERIALIZED (SELECT rid, count(*) n FROM s GROUP BY rid),
pair AS (SELECT a.rid a, b.rid b, count(*) c FROM s a JOIN s b ON a.s = b.s AND a.rid < b.rid GROUP BY ALL),
link AS MATERIALIZED (SELECT a, b FROM pair JOIN size x ON x.rid = a JOIN size y ON y.rid = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
both_ways AS MATERIALIZED (SELECT a, b FROM link UNION ALL SELECT b, a FROM link),
reach AS (SELECT rid, rid other FROM size UNION SELECT reach.rid, e.b FROM reach JOIN both_ways e ON e.a = reach.other)
SELECT d.doc_id, coalesce(size.n, 0) n_shingles, coalesce(c.least, d.doc_id) component_id FROM d LEFT JOIN size USING (rid)
LEFT JOIN (SELECT reach.rid, min(o.doc_id) least FROM reach JOIN d o ON o.rid = reach.other GROUP BY reach.rid) c USING (rid)"""

_ESCAPED = "replace(replace(replace({0}, '\\', '\\\\'), '###', '\\###'), '</turn>', '\\</turn>')"

CHAT = f"""WITH r AS (SELECT CAST(conv_id AS BIGINT) conv_id, CAST(turn AS BIGINT) turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
UNION ALL SELECT -7, 0, 'user', '\\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\\### Assistant: </turn> ok'),
t AS (SELECT *, row_number() OVER o i, count(*) OVER (PARTITION BY conv_id) n, 4 + length(replace({_ESCAPED.format("role")}, ':', '\\:')) + 2 + length({_ESCAPED.format("text")}) + 8 size FROM r
WINDOW o AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text)),
u AS (SELECT *, sum(size) OVER (PARTITION BY conv_id ORDER BY i) upto FROM t)
SELECT conv_id, count(*) n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY i)) turns_sha256, length(coalesce(string_agg(text, '' ORDER BY i) FILTER (role = 'assistant'), '')) loss_chars,
sha256(coalesce(string_agg(text, '' ORDER BY i) FILTER (role = 'assistant'), '')) loss_sha256, CAST(sum(upto) FILTER (role = 'assistant' OR i = n) AS BIGINT) formatted_chars, count(*) FILTER (role = 'assistant' OR i = n) n_examples
FROM u GROUP BY conv_id"""

#: Rows that take part: an id, and finite components only.
TOP_K = """WITH fine AS (
  SELECT CAST(vec_id AS BIGINT) vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 256) AS DOUBLE)) v, len(embedding) d FROM embeddings
  WHERE vec_id IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
q AS (SELECT vec_id query_id, min(v) w, len(min(v)) d FROM fine WHERE vec_id % 50 = 0 GROUP BY vec_id),
s AS (SELECT query_id, vec_id, CAST(list_dot_product(w, v) AS BIGINT) score FROM q JOIN fine r ON r.d = q.d AND vec_id <> query_id)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
FROM s QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 5"""

WORD_REPEATS = f"""WITH {_WORDS.format(text="coalesce(text, '')")},
win AS (SELECT rid, i p, md5(string_agg(word, ' ') OVER (PARTITION BY rid ORDER BY i ROWS BETWEEN CURRENT ROW AND 34 FOLLOWING)) h FROM x WHERE n >= 35 QUALIFY i <= n - 34),
hit AS (SELECT rid, p FROM win WHERE h IN (SELECT h FROM win GROUP BY h HAVING count(*) > 1)), {_RUNS.format(length=35)},
kept AS (SELECT x.rid, string_agg(word, ' ' ORDER BY i) t FROM x WHERE NOT EXISTS (SELECT 1 FROM run WHERE run.rid = x.rid AND x.i >= run.a AND x.i < run.b) GROUP BY x.rid)
SELECT doc_id, CAST(len(w) AS BIGINT) n_words, coalesce(n_removed, 0) n_removed, sha256(coalesce(t, '')) kept_sha256 FROM d LEFT JOIN gone USING (rid) LEFT JOIN kept USING (rid)"""

BYTE_REPEATS = f"""WITH d AS (SELECT row_number() OVER () rid, doc_id, hex(encode(coalesce(text, ''))) x FROM documents),
e AS (SELECT rid, x, length(x) // 2 n FROM d), start AS (SELECT rid, x, unnest(range(0, n - 399)) p FROM e WHERE n >= 400),
win AS MATERIALIZED (SELECT rid, p, md5(substring(x, 2 * p + 1, 800)) h FROM start),
hit AS (SELECT rid, p FROM win WHERE h IN (SELECT h FROM win GROUP BY h HAVING count(*) > 1)), {_RUNS.format(length=400)},
edge AS (SELECT rid, coalesce(lag(b) OVER (PARTITION BY rid ORDER BY a), 0) f, a t FROM run UNION ALL SELECT e.rid, coalesce(max(b), 0), e.n FROM e LEFT JOIN run USING (rid) GROUP BY e.rid, e.n),
kept AS (SELECT rid, string_agg(substring(x, 2 * f + 1, 2 * (t - f)), '' ORDER BY f) k FROM edge JOIN e USING (rid) WHERE t > f GROUP BY rid)
SELECT doc_id, CAST(e.n AS BIGINT) n_bytes, coalesce(n_removed, 0) n_removed, coalesce(n_spans, 0) n_spans, sha256(unhex(coalesce(k, ''))) kept_sha256 FROM d JOIN e USING (rid) LEFT JOIN gone USING (rid) LEFT JOIN kept USING (rid)"""
