"""DuckDB SQL for the operators that SQL can express."""

from __future__ import annotations

from . import quality_rules, window_dedup
from .block_matrix_ann import ORACLE as NEAREST

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^ \t-\r]+')"

REPEATED_WINDOWS = f"""
WITH d AS (SELECT CAST(doc_id AS BIGINT) AS doc_id, {_WORDS} AS w FROM documents),
x AS (SELECT doc_id, w, unnest(range(1, len(w) - {window_dedup.WIDTH - 2})) AS i FROM d WHERE len(w) >= {window_dedup.WIDTH}),
h AS (SELECT doc_id, i, sha256(array_to_string(w[i:i + {window_dedup.WIDTH - 1}], ' ')) AS t FROM x),
f AS (SELECT t, min(doc_id) AS low FROM h GROUP BY t),
v AS (SELECT h.doc_id, h.i FROM h JOIN f ON h.t = f.t AND h.doc_id > f.low),
g AS (SELECT doc_id, list(DISTINCT p) AS gone FROM (SELECT doc_id, unnest(range(i, i + {window_dedup.WIDTH})) AS p FROM v) y GROUP BY doc_id),
p AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS p, unnest(w) AS word FROM d),
q AS (SELECT DISTINCT doc_id, unnest(gone) AS p FROM g),
k AS (SELECT p.doc_id, count(*) AS n, string_agg(p.word, ' ' ORDER BY p.p) AS t FROM p LEFT JOIN q ON q.doc_id = p.doc_id AND q.p = p.p WHERE q.p IS NULL GROUP BY p.doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(k.n, 0) AS BIGINT) AS n_removed, sha256(coalesce(k.t, '')) AS kept_sha256
FROM d LEFT JOIN k ON k.doc_id = d.doc_id
"""

_LINE = r"trim(regexp_replace(regexp_replace(lower(x), '[0-9]+', '0', 'g'), '[ \t-\r]+', ' ', 'g'))"
LINE_FREQUENCY = rf"""
WITH d AS (SELECT CAST(doc_id AS BIGINT) AS doc_id, coalesce('=' || source, '') AS source, coalesce(text, '') AS text, {_WORDS} AS w FROM documents),
i AS (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM d WHERE len(w) > 3),
t AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, w[i], w[i + 1], w[i + 2]) AS n FROM i),
r AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM t WHERE n > 1) y GROUP BY doc_id),
l AS (SELECT doc_id, source, text, unnest(list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^ \t-\r]'))) AS x FROM d),
a AS (SELECT doc_id, count(*) - count(DISTINCT x) AS dups FROM l GROUP BY doc_id),
z AS (SELECT doc_id, source, text, {_LINE} AS line, len(regexp_extract_all(x, '[^ \t-\r]+')) AS words FROM l),
c AS (SELECT source, line, count(DISTINCT text) AS n FROM z GROUP BY source, line HAVING count(DISTINCT text) > {quality_rules.MAX_DOCUMENTS}),
o AS (SELECT source, count(DISTINCT text) AS n FROM d GROUP BY source),
m AS (SELECT c.source, line FROM c JOIN o ON c.source = o.source AND c.n > o.n * {quality_rules.MAX_SHARE}::DOUBLE),
g AS (SELECT doc_id, count(*) AS lines, sum(words) AS words FROM z JOIN m ON z.source = m.source AND z.line = m.line GROUP BY doc_id),
s AS (
  SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars, CAST(len(regexp_extract_all(text, '[#*$%&|<>]')) AS BIGINT) AS n_symbols,
    coalesce(a.dups, 0) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words, coalesce(g.lines, 0) AS n_removed_lines, CAST(coalesce(g.words, 0) AS BIGINT) AS gone
  FROM d LEFT JOIN a ON a.doc_id = d.doc_id LEFT JOIN r ON r.doc_id = d.doc_id LEFT JOIN g ON g.doc_id = d.doc_id
),
b AS (SELECT *, n_words < {quality_rules.MIN_WORDS} OR 100 * n_repeat_words > {quality_rules.MAX_REPEATED} * n_words AS base_failed, CASE WHEN n_words > 0 THEN greatest(0.0::DOUBLE, 1.0::DOUBLE - gone / n_words) ELSE 1.0::DOUBLE END AS left_share FROM s)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, n_removed_lines, left_share, NOT base_failed AND left_share >= {quality_rules.LEAST_LEFT} AS kept FROM b
"""

SQL = {"op1_line_frequency": LINE_FREQUENCY, "op9_block_matrix_ann": NEAREST, "op10_window_dedup": REPEATED_WINDOWS}
