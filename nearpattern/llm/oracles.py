"""DuckDB SQL of the operators' queries, where SQL can express them.

Without SQL: op2 (crc32), op3 (a forest), op7 and op9 (tokenizer), op10 (a Bloom
filter). Those are tested against brute force or exact round trips.
"""

from __future__ import annotations

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_SPACED = r"[^\x20\x09-\x0D]+"
_ALNUM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def _words(pattern: str, lower: bool = True) -> str:
    text = "coalesce(text, '')"
    text = f"translate({text}, '{_UPPER}', '{_LOWER}')" if lower else text
    return f"regexp_extract_all({text}, '{pattern}')"


NEAR_DUPLICATES = f"""
WITH RECURSIVE t AS (SELECT doc_id, {_words(_SPACED)} AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(list_slice(w, i, i + 4), ' '))
  WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS shingle FROM t),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.shingle = b.shingle AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id),
links AS MATERIALIZED (SELECT a, b FROM pairs JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)),
arcs AS MATERIALIZED (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach(doc_id, root) AS (SELECT doc_id, doc_id FROM documents UNION SELECT arcs.b, reach.root FROM reach JOIN arcs ON reach.doc_id = arcs.a)
SELECT reach.doc_id AS doc_id, coalesce(any_value(n.n), 0) AS n_shingles, min(root) AS component_id, reach.doc_id = min(root) AS kept
FROM reach LEFT JOIN n ON n.doc_id = reach.doc_id GROUP BY reach.doc_id"""

QUALITY = f"""
WITH t AS MATERIALIZED (SELECT doc_id, coalesce(text, '') AS text, {_words(_SPACED, lower=False)} AS w FROM documents),
windows AS (SELECT doc_id, unnest(range(1, len(w) - 1)) AS i, unnest(list_transform(range(1, len(w) - 1), lambda i: array_to_string(list_slice(w, i, i + 2), ' '))) AS g FROM t),
often AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM windows) WHERE c > 1),
covered AS (SELECT doc_id, count(DISTINCT i + d) AS n FROM often, (VALUES (0), (1), (2)) v(d) GROUP BY doc_id),
lines AS (SELECT doc_id, count(*) AS n, count(DISTINCT line) AS different FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM t) WHERE regexp_matches(line, '{_SPACED}') GROUP BY doc_id),
m AS (SELECT t.doc_id AS doc_id, len(w) AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars, length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS n_symbols,
  coalesce(lines.n - different, 0) AS n_dup_lines, coalesce(covered.n, 0) AS n_repeat_words, coalesce(lines.n, 0) AS n_lines FROM t LEFT JOIN covered USING (doc_id) LEFT JOIN lines USING (doc_id)),
b AS (SELECT *, ((n_words < 50)::BIGINT + 2 * (100 * n_repeat_words > 50 * n_words)::BIGINT + 4 * (word_chars < 2 * n_words OR word_chars > 15 * n_words)::BIGINT + 8 * (2 * n_symbols > n_words)::BIGINT
  + 16 * (100 * n_dup_lines > 50 * n_lines)::BIGINT + 32 * (n_words > 1000000)::BIGINT) AS mask FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (mask & 3) <> 0 AS base_failed, (mask & 31) = 0 AS kept, n_lines, mask FROM b"""

ABLATIONS = f"""
SELECT rule, bit, count(*) FILTER ((mask & bit) <> 0) AS failed, count(*) FILTER ((mask & 31) = bit) AS only_this_rule
FROM ({QUALITY}) q, (VALUES ('few_words', 1::BIGINT), ('repeated_words', 2), ('word_length', 4), ('symbols', 8), ('repeated_lines', 16)) r(rule, bit) GROUP BY rule, bit"""

#: The given pages keep their main text in one article of headings and paragraphs, and use these references.
HTML_TEXT = r"""
WITH m AS (SELECT page_id, url, regexp_replace(regexp_extract(coalesce(html, ''), '(?s)<article>(.*)</article>', 1), '\s+', ' ', 'g') AS m FROM pages),
b AS (SELECT page_id, url, unnest(string_split(regexp_replace(replace(regexp_replace(m, '</?b>', '', 'g'), '<br>', ' '), '</?(p|h1)>', chr(10), 'g'), chr(10))) AS raw, generate_subscripts(string_split(regexp_replace(replace(regexp_replace(m, '</?b>', '', 'g'), '<br>', ' '), '</?(p|h1)>', chr(10), 'g'), chr(10)), 1) AS i FROM m),
d AS (SELECT page_id, url, i, trim(regexp_replace(replace(replace(replace(replace(replace(raw, '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&'), '\s+', ' ', 'g')) AS block FROM b)
SELECT page_id, url, coalesce(string_agg(block, chr(10) ORDER BY i) FILTER (block <> ''), '') AS text, length(coalesce(string_agg(block, chr(10) ORDER BY i) FILTER (block <> ''), '')) AS n_chars FROM d GROUP BY page_id, url"""

LINE_DEDUP = f"""
WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents WHERE text IS NOT NULL),
h AS (SELECT *, ('0x' || substr(md5(line), 1, 5))::BIGINT AS h FROM l),
b AS (SELECT *, ((lag(h, 1, 0) OVER w * 31 + h) % 1048576) % 3 = 0 OR length(line) >= 300 OR coalesce(length(lead(line) OVER w) >= 300, false) AS ended FROM h WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
c AS (SELECT *, coalesce(sum(ended::INT) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS chunk FROM b),
g AS (SELECT doc_id, chunk, count(*) AS n, string_agg(line, chr(10) ORDER BY i) AS body FROM c GROUP BY doc_id, chunk),
r AS (SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, chunk) > 1 AND (n >= 2 OR length(body) >= 300 OR len(regexp_extract_all(body, '{_SPACED}')) > 50) AS gone FROM g),
k AS (SELECT doc_id, coalesce(string_agg(body, chr(10) ORDER BY chunk) FILTER (NOT gone), '') AS text, sum(n)::BIGINT AS n_lines, coalesce(sum(n) FILTER (gone), 0)::BIGINT AS n_removed FROM r GROUP BY doc_id)
SELECT d.doc_id AS doc_id, k.text AS text, coalesce(n_lines, 0) AS n_lines, coalesce(n_removed, 0) AS n_removed FROM documents d LEFT JOIN k USING (doc_id)"""

DECONTAMINATION = f"""
WITH d AS MATERIALIZED (SELECT doc_id, {_words(_ALNUM)} AS w FROM documents),
q AS (SELECT item_id, {_words(_ALNUM)} AS w FROM benchmark),
qw AS MATERIALIZED (SELECT DISTINCT item_id, least(len(w), 13) AS n, unnest(list_transform(range(1, greatest(2, len(w) - 11)), lambda i: array_to_string(list_slice(w, i, i + 12), ' '))) AS g FROM q WHERE len(w) > 0),
sizes AS (SELECT DISTINCT n FROM qw),
dw AS (SELECT doc_id, n, unnest(range(1, len(w) - n + 2)) AS i, unnest(list_transform(range(1, len(w) - n + 2), lambda i: array_to_string(list_slice(w, i, i + n - 1), ' '))) AS g FROM d, sizes WHERE len(w) >= n),
found AS MATERIALIZED (SELECT doc_id, i, dw.n AS n, item_id FROM dw JOIN qw ON dw.n = qw.n AND dw.g = qw.g),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM found) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, sha256(string_agg(item, ',' ORDER BY item)) AS digest FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM found) GROUP BY doc_id)
SELECT d.doc_id AS doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, coalesce(digest, sha256('')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN items USING (doc_id)"""

ORACLES = {
    "op1_near_duplicates": NEAR_DUPLICATES,
    "op4_quality_rules": QUALITY,
    "op5_html_text": HTML_TEXT,
    "op6_line_dedup": LINE_DEDUP,
    "op8_decontamination": DECONTAMINATION,
    "quality_ablations": ABLATIONS,
}
