"""DuckDB twins of the queries that SQL can express."""

from __future__ import annotations

from . import substring_dedup
from .line_dedup import ALONE, RUN
from .quality_rules import LEAST_WORDS, MOST_REPEATED_PERCENT, RULES, STOP_WORDS

_SPACE = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"


def _quality_rules() -> str:
    tests = []
    for r in RULES:
        top, bottom = r.measure.split(" / ")
        ratio = f"({top}::DOUBLE / nullif({bottom}, 0))"
        limits = [f"{ratio} < {r.least}"] * (r.least is not None) + [f"{ratio} > {r.most}"] * (r.most is not None)
        tests.append(f"coalesce(n_words >= {r.from_words} AND ({' OR '.join(limits)}), false)")
    stops = ", ".join(f"'{w}'" for w in STOP_WORDS)
    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
a AS (SELECT doc_id, text, regexp_extract_all(text, '[^ \\t\\n\\x0B\\f\\r]+') AS ws,
        list_filter(string_split(text, chr(10)), lambda l: length(trim(l, {_SPACE})) > 0) AS ls FROM d),
w AS (SELECT doc_id, unnest(ws) AS w, generate_subscripts(ws, 1) AS i FROM a),
g AS (SELECT doc_id, i, w AS w0, lead(w, 1) OVER o AS w1, lead(w, 2) OVER o AS w2, lead(w, 3) OVER o AS w3, lead(w, 4) OVER o AS w4
      FROM w WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
r AS (SELECT doc_id, i FROM g WHERE w4 IS NOT NULL QUALIFY count(*) OVER (PARTITION BY doc_id, w0, w1, w2, w3, w4) > 1),
n AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM r, range(5) t(k) GROUP BY doc_id),
m AS (SELECT a.doc_id, len(ws) AS n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT AS word_chars,
        length(text) - length(translate(text, '#*$%&|<>', '')) AS n_symbols, len(ls) AS n_lines,
        len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(n.n_repeat_words, 0) AS n_repeat_words,
        len(list_filter(ws, lambda x: x IN ({stops}))) AS n_stop_words,
        length(text) - length(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', '')) AS n_capitals,
        length(text) - length(translate(text, '!', '')) AS n_exclaims,
        len(list_filter(ls, lambda l: ends_with(rtrim(l, ' '), '...') OR ends_with(rtrim(l, ' '), chr(8230)))) AS n_ellipsis_lines
      FROM a LEFT JOIN n USING (doc_id)),
f AS (SELECT *, n_words < {LEAST_WORDS} OR 100 * n_repeat_words > {MOST_REPEATED_PERCENT} * n_words AS base_failed FROM m)
SELECT doc_id, n_words::BIGINT AS n_words, word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
  n_repeat_words::BIGINT AS n_repeat_words, base_failed, NOT base_failed AND NOT ({' OR '.join(tests)}) AS kept FROM f"""


_LINE_WINNOWING = f"""
WITH a AS (SELECT doc_id, coalesce(text, '') AS text, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) - 1 AS i FROM a),
n AS (SELECT doc_id, i, trim(line, ' ') AS line, row_number() OVER (PARTITION BY doc_id ORDER BY i) AS o, count(*) OVER (PARTITION BY doc_id) AS lines
      FROM l WHERE trim(line, ' ') <> ''),
w AS (SELECT doc_id, o, list(line) OVER v AS content, list(i) OVER v AS places FROM n
      WINDOW v AS (PARTITION BY doc_id ORDER BY o ROWS BETWEEN CURRENT ROW AND {RUN - 1} FOLLOWING)),
e AS (SELECT 'run' AS kind, doc_id, o, content, places FROM w WHERE len(places) = {RUN}
      UNION ALL SELECT 'whole', doc_id, 1, list(line ORDER BY o), list(i ORDER BY o) FROM n WHERE lines < {RUN} GROUP BY doc_id
      UNION ALL SELECT 'alone', doc_id, o, [line], [i] FROM n WHERE len(regexp_extract_all(line, '[^ \\t\\n\\x0B\\f\\r]+')) >= {ALONE}),
f AS (SELECT *, row_number() OVER (PARTITION BY kind, content ORDER BY doc_id, o) AS k FROM e),
r AS (SELECT DISTINCT doc_id, unnest(places) AS i FROM f WHERE k > 1),
k AS (SELECT l.doc_id, string_agg(l.line, chr(10) ORDER BY l.i) AS text FROM l ANTI JOIN r USING (doc_id, i) GROUP BY l.doc_id),
g AS (SELECT doc_id, list(i::INT ORDER BY i) AS removed_lines FROM r GROUP BY doc_id)
SELECT a.doc_id, coalesce(k.text, '') AS text, coalesce(g.removed_lines, []) AS removed_lines
FROM a LEFT JOIN k USING (doc_id) LEFT JOIN g USING (doc_id)"""

_GAP, _SENTENCE = "[ \\t\\n\\x0B\\f\\r.!?]*", "[^ \\t\\n\\x0B\\f\\r.!?][^\\n.!?]*[.!?]*"

_UNIT_HASH = f"""
WITH a AS (SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '({_GAP})({_SENTENCE})', 1) AS gaps,
        regexp_extract_all(coalesce(text, ''), '({_GAP})({_SENTENCE})', 2) AS parts FROM documents),
s AS (SELECT doc_id, unnest(gaps) AS gap, unnest(parts) AS part, generate_subscripts(parts, 1) AS i FROM a),
p AS (SELECT doc_id, i, gap, part, (sum(length(gap) + length(part)) OVER w)::BIGINT AS stop, lower(array_to_string(regexp_extract_all(part, '[^ \\t\\n\\x0B\\f\\r]+'), ' ')) AS words,
        len(regexp_extract_all(part, '[^ \\t\\n\\x0B\\f\\r]+')) AS size FROM s WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
t AS (SELECT *, sum(size) OVER (PARTITION BY doc_id) AS total,
        coalesce(sum((size >= {substring_dedup.LEAST_WORDS})::INT) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS closed FROM p),
u AS (SELECT doc_id, total < {substring_dedup.RUN_WORDS} AS short, CASE WHEN total < {substring_dedup.RUN_WORDS} THEN 0 ELSE closed END AS unit, string_agg(words, ' ' ORDER BY i) AS words,
        sum(size) AS size, min(stop - length(part)) AS start, max(stop) AS stop FROM t GROUP BY ALL),
f AS (SELECT *, row_number() OVER (PARTITION BY short, words ORDER BY doc_id, unit) AS k FROM u),
r AS (SELECT *, unit - row_number() OVER (PARTITION BY doc_id ORDER BY unit) AS run FROM f WHERE k > 1),
g AS (SELECT doc_id, min(start) AS start, max(stop) AS stop FROM r GROUP BY doc_id, run HAVING bool_or(short) OR sum(size) >= {substring_dedup.RUN_WORDS}),
h AS (SELECT doc_id, start, stop, lag(stop, 1, 0) OVER (PARTITION BY doc_id ORDER BY start) AS free FROM g),
k AS (SELECT doc_id, string_agg(CASE WHEN free > 0 THEN ltrim(substr(text, free + 1, start - free), ' ' || chr(9)) ELSE substr(text, 1, start) END, '' ORDER BY start) AS kept,
        max(stop) AS last, list(start::BIGINT || ':' || stop::BIGINT ORDER BY start) AS spans FROM h JOIN a USING (doc_id) GROUP BY doc_id)
SELECT doc_id, CASE WHEN last IS NULL THEN text ELSE kept || ltrim(substr(text, last + 1), ' ' || chr(9)) END AS text, coalesce(spans, []) AS removed_spans
FROM a LEFT JOIN k USING (doc_id)"""

ORACLES = {"op3_line_winnowing": _LINE_WINNOWING, "op10_unit_hash_dedup": _UNIT_HASH, "op8_quality_rules": _quality_rules()}
