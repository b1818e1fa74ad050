"""DuckDB SQL for the operators' queries that SQL can express."""

from __future__ import annotations

_UP, _LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_NORMAL = f"list_filter(string_split_regex(translate(coalesce(text, ''), '{_UP}', '{_LOW}'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '')"
_BLANK = "list_filter(string_split_regex({}, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '')"

DECONTAMINATION = f"""
WITH b AS (SELECT item_id, {_NORMAL} AS w FROM benchmark),
win AS (SELECT DISTINCT item_id::varchar AS item, w[i : i + 12] AS win FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS i FROM b WHERE len(w) > 0)),
d AS (SELECT doc_id, {_NORMAL} AS w FROM documents),
p AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS i FROM d),
h AS (SELECT p.doc_id, i, len(win) AS l, item FROM p JOIN win ON p.word = win[1] JOIN d ON d.doc_id = p.doc_id WHERE d.w[i : i + len(win) - 1] = win),
c AS (SELECT doc_id, count(*) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(i, i + l)) AS q FROM h) GROUP BY 1),
n AS (SELECT doc_id, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM h GROUP BY 1)
SELECT doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
  coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN n USING (doc_id)"""

QUALITY_RULES = f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, {_BLANK.format("coalesce(text, '')")} AS w FROM documents),
p AS (SELECT doc_id, i, [word, lead(word, 1) OVER o, lead(word, 2) OVER o, lead(word, 3) OVER o, lead(word, 4) OVER o] AS g, lead(word, 4) OVER o AS z
  FROM (SELECT doc_id, unnest(w) AS word, unnest(range(len(w))) AS i FROM d) WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
r AS (SELECT doc_id, i FROM p WHERE z IS NOT NULL QUALIFY count(*) OVER (PARTITION BY doc_id, g) > 1),
n AS (SELECT doc_id, count(*) AS n_repeat_words FROM (SELECT DISTINCT doc_id, unnest(range(i, i + 5)) AS q FROM r) GROUP BY 1),
l AS (SELECT doc_id, count(*) AS n_lines, count(*) - count(DISTINCT line) AS n_dup_lines FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]') GROUP BY 1),
m AS (SELECT doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols,
  coalesce(n_lines, 0) AS n_lines, coalesce(n_dup_lines, 0) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words,
  length(t) - length(regexp_replace(t, '[A-Z]', '', 'g')) AS n_capitals, length(t) - length(replace(t, '!', '')) AS n_exclaims
  FROM d LEFT JOIN l USING (doc_id) LEFT JOIN n USING (doc_id)),
f AS (SELECT *, (n_words < 10)::bigint + 2 * (100 * n_repeat_words > 20 * n_words)::bigint + 4 * (10 * n_symbols > n_words)::bigint + 8 * (n_lines >= 4 AND 2 * n_dup_lines > n_lines)::bigint
  + 16 * (n_words > 0 AND (word_chars < 2 * n_words OR word_chars > 25 * n_words))::bigint + 32 * (n_words > 0 AND 2 * n_capitals > word_chars)::bigint + 64 * (2 * n_exclaims > n_words)::bigint AS failed_bits FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, failed_bits & 3 <> 0 AS base_failed, failed_bits = 0 AS kept, failed_bits FROM f"""

NEAR_DEDUP = f"""
WITH RECURSIVE d AS (SELECT doc_id, {_BLANK.format(f"translate(coalesce(text, ''), '{_UP}', '{_LOW}')")} AS w FROM documents),
p AS (SELECT doc_id, [word, lead(word, 1) OVER o, lead(word, 2) OVER o, lead(word, 3) OVER o] AS g, lead(word, 3) OVER o AS z
  FROM (SELECT doc_id, unnest(w) AS word, unnest(range(len(w))) AS i FROM d WHERE len(w) >= 4) WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
s AS (SELECT DISTINCT doc_id, g FROM p WHERE z IS NOT NULL UNION ALL SELECT doc_id, w FROM d WHERE len(w) BETWEEN 1 AND 3),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s AS a JOIN s AS b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (SELECT a, b FROM c JOIN n AS x ON x.doc_id = a JOIN n AS y ON y.doc_id = b WHERE 100 * k >= 80 * (x.n + y.n - k)),
r AS (SELECT a AS v, b AS u FROM e UNION SELECT r.v, e.b FROM r JOIN e ON e.a = r.u)
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, least(d.doc_id, coalesce(min(u), d.doc_id)) AS component_id, d.doc_id <= coalesce(min(u), d.doc_id) AS kept
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN r ON r.v = d.doc_id GROUP BY d.doc_id, n"""

SQL = {"op1_decontamination": DECONTAMINATION, "op2_quality_rules": QUALITY_RULES, "op7_near_dedup": NEAR_DEDUP}
