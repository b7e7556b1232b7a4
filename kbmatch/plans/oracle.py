"""DuckDB SQL of the engine with filters F1 to F4, step by step, as common table expressions."""

from __future__ import annotations

from ..functions import values
from ..functions.lexicon import COMPARATORS, NUMBER_WORDS, STOP_WORDS, UNITS, WEAK_COMPARATORS
from ..functions.tokens import TOKEN
from . import fixtures as fx

_STOP = "', '".join(STOP_WORDS)
_WORDS = "', '".join(NUMBER_WORDS)
_CAMEL = r"regexp_replace(regexp_replace({t}, '([a-z0-9])([A-Z])', '\1 \2', 'g'), '([A-Z]+)([A-Z][a-z])', '\1 \2', 'g')"
_PARTS = "list_filter(string_split(regexp_replace(" + _CAMEL + ", '_+', ' ', 'g'), ' '), lambda x: x <> '')"
_TYPE = rf"""CASE WHEN regexp_matches(term, '^[0-9]+(\.[0-9]+){{2,}}$') THEN 'VERSION' WHEN regexp_matches(term, '^[0-9]{{1,3}}(,[0-9]{{3}})+(\.[0-9]+)?$') THEN 'NUMERIC'
  WHEN regexp_matches(term, '^[0-9]+\.[0-9]+$') THEN 'FLOAT' WHEN regexp_matches(term, '^[0-9]+$') THEN 'NUMERIC' WHEN regexp_matches(term, '^0x[0-9a-f]+$') THEN 'NUMERIC'
  WHEN term IN ('{_WORDS}') THEN 'NUMERIC' WHEN term IN ('true', 'false') THEN 'BOOLEAN' END"""


def _operators(pairs) -> str:
    return "CASE p " + " ".join(f"WHEN '{p}' THEN '{o}'" for p, o in pairs) + " END"


def _found(pattern: str, pairs) -> str:
    """A list of {op, value} from column span."""
    quoted = pattern.replace("'", "''")
    return f"list_transform(list_zip(regexp_extract_all(span, '{quoted}', 1), regexp_extract_all(span, '{quoted}', 2)), lambda z: {{'op': {_operators(pairs).replace('CASE p', 'CASE z[1]')}, 'value': z[2]}})"


#: A stated value as a number: number words, digits with an optional unit, truth values.
_NUMBER = "regexp_extract(v, '^([0-9][0-9,]*(?:\\.[0-9]+)?)', 1)"
_FACTOR = "CASE lower(regexp_extract(v, '^[0-9][0-9,]*(?:\\.[0-9]+)?\\s*([A-Za-z]+)', 1)) " + " ".join(f"WHEN '{u}' THEN {float(f)}" for u, _, f in UNITS) + " ELSE 1.0 END"
_VALUE = f"CASE WHEN list_contains(['{_WORDS}'], v) THEN list_position(['{_WORDS}'], v)::DOUBLE WHEN v = 'true' THEN 1.0 WHEN v = 'false' THEN 0.0 WHEN {_NUMBER} <> '' THEN CAST(replace({_NUMBER}, ',', '') AS DOUBLE) * {_FACTOR} END"

#: Tokens, postings, names and the best window of each name in each article.
WINDOWS = f"""settings AS MATERIALIZED ({fx.SETTINGS}),
arts AS MATERIALIZED (SELECT article_id, body FROM ({fx.ARTICLES}) a),
forward AS MATERIALIZED (SELECT article_id, regexp_extract_all(lower(body), '{TOKEN}') AS words FROM arts),
lengths AS (SELECT article_id, len(words) AS length, avg(len(words)) OVER () AS avg_len FROM forward),
every AS MATERIALIZED (SELECT article_id, pos, lower(unnest(CASE WHEN len(p) > 1 THEN list_prepend(raw, p) ELSE [raw] END)) AS term
  FROM (SELECT article_id, pos, raw, {_PARTS.format(t='raw')} AS p FROM (SELECT article_id, unnest(range(1, len(w) + 1)) AS pos, unnest(w) AS raw FROM (SELECT article_id, regexp_extract_all(body, '{TOKEN}') AS w FROM arts)))),
indexed AS MATERIALIZED (SELECT * FROM every WHERE term NOT IN ('{_STOP}')),
hinted AS MATERIALIZED (SELECT article_id, hint, list(pos) AS places FROM (SELECT article_id, pos, {_TYPE} AS hint FROM every) t WHERE hint IS NOT NULL GROUP BY ALL),
post AS MATERIALIZED (SELECT term, article_id, count(*) AS tf, list(pos) AS places FROM indexed GROUP BY ALL),
idf AS MATERIALIZED (SELECT term, 1 + ln((SELECT count(*) FROM arts) / count(*)) AS idf FROM post GROUP BY term),
names AS MATERIALIZED (SELECT param, term, row_number() OVER (PARTITION BY param ORDER BY first) - 1 AS rank, count(*) OVER (PARTITION BY param) AS n
  FROM (SELECT param, term, min(i) AS first FROM (SELECT param, unnest(t) AS term, unnest(range(0, len(t))) AS i
    FROM (SELECT param, list_transform({_PARTS.format(t='param')}, lambda x: lower(x)) AS t FROM (SELECT DISTINCT param FROM settings))) GROUP BY ALL)),
places AS MATERIALIZED (SELECT q.param, q.n, q.rank, a.article_id, a.pos, i.idf FROM names q JOIN indexed a ON a.term = q.term JOIN idf i ON i.term = q.term),
inside AS (SELECT h.param, h.article_id, h.n, s.pos AS lo, h.rank, min(h.pos) AS pos, any_value(h.idf) AS idf
  FROM (SELECT DISTINCT param, article_id, pos FROM places) s JOIN places h ON h.param = s.param AND h.article_id = s.article_id AND h.pos BETWEEN s.pos AND s.pos + 15 GROUP BY ALL),
framed AS (SELECT param, article_id, n, lo, count(*) AS m, max(pos) AS hi, list(pos ORDER BY rank) AS ps, sum(idf) AS si, sum(idf * idf) AS si2 FROM inside GROUP BY ALL),
moved AS (SELECT *, n - m AS d1, list_sum(list_transform(CASE WHEN len(list_distinct(ps)) < len(ps) THEN list_sort(list_distinct(ps)) ELSE ps END, lambda p, i: abs(p - (list_min(ps) + i - 1)))) AS d2 FROM framed),
best AS MATERIALIZED (SELECT b.*, l.length, l.avg_len FROM (SELECT *, row_number() OVER (PARTITION BY param, article_id ORDER BY m DESC, d2, lo) AS rn FROM moved) b JOIN lengths l ON l.article_id = b.article_id WHERE rn = 1 AND (m >= 2 OR n < 2)),
spans AS MATERIALIZED (SELECT b.*, array_to_string(f.words[greatest(lo - 6, 1) : hi + 8], ' ') AS span, f.words[hi + 1] AS after FROM best b JOIN forward f ON f.article_id = b.article_id)"""

#: Comparisons read from the spans.
CONSTRAINTS = rf"""strong AS (SELECT *, {_found(values.COMPARISON, COMPARATORS)} AS said FROM spans),
weak AS (SELECT *, CASE WHEN len(said) > 0 THEN said ELSE {_found(values.WEAK_COMPARISON, WEAK_COMPARATORS)} END AS told FROM strong),
compared AS MATERIALIZED (SELECT *, CASE WHEN len(told) > 0 THEN told WHEN regexp_matches(after, '^(?:[0-9][0-9.,]*|true|false)$') THEN [{{'op': '=', 'value': after}}] ELSE told END AS ops FROM weak)"""

_TRUE = "CASE op WHEN '<' THEN num < told WHEN '<=' THEN num <= told WHEN '>' THEN num > told WHEN '>=' THEN num >= told WHEN '=' THEN num = told WHEN '!=' THEN num <> told ELSE FALSE END"
#: Distinct pairs with their values, and the pairs for which a comparison is true.
PAIRS = f"""pairs AS MATERIALIZED (SELECT param, value_raw, {_VALUE} AS num, CASE WHEN value_raw IN ('true', 'false') THEN 'BOOLEAN' ELSE 'NUMERIC' END AS hint FROM (SELECT DISTINCT param, value_raw, value_raw AS v FROM settings) s),
stated AS MATERIALIZED (SELECT param, article_id, op, v IN ('true', 'false') AS truth, {_VALUE} AS told FROM (SELECT param, article_id, o.op AS op, o.value AS v FROM (SELECT param, article_id, unnest(ops) AS o FROM compared) u) w),
fired AS MATERIALIZED (SELECT DISTINCT p.param, p.value_raw, p.hint, s.article_id FROM pairs p JOIN stated s ON s.param = p.param WHERE {_TRUE} AND ((p.hint = 'BOOLEAN') = s.truth OR op IN ('=', '!=')))"""

#: Hits of both matchers on all pairs, and their weighted sum.
SCORED = """near AS MATERIALIZED (SELECT * FROM best WHERE m >= 0.7 * n),
sums AS (SELECT q.param, p.article_id, sum(p.tf * i.idf * i.idf) AS w FROM names q JOIN post p ON p.term = q.term JOIN idf i ON i.term = q.term GROUP BY ALL),
exact_hits AS (SELECT b.param, q.value_raw, b.article_id, (s.w + v.tf * i.idf * i.idf) / (1 + b.n - b.m) AS score
  FROM near b JOIN sums s ON s.param = b.param AND s.article_id = b.article_id JOIN pairs q ON q.param = b.param JOIN post v ON v.article_id = b.article_id AND v.term = lower(q.value_raw) JOIN idf i ON i.term = v.term
  WHERE len(list_filter(v.places, lambda x: x >= b.lo AND x <= b.hi + 8)) > 0),
beside AS (SELECT b.param, b.article_id, h.hint FROM near b JOIN hinted h ON h.article_id = b.article_id WHERE len(list_filter(h.places, lambda x: x >= b.lo - 15 AND x <= b.hi + 15)) > 0),
proximity_hits AS (SELECT f.param, f.value_raw, f.article_id, b.m / b.n / (1 + b.d1 + b.d2) * b.si / sqrt(b.si2) * b.avg_len / b.length AS score
  FROM fired f JOIN near b ON b.param = f.param AND b.article_id = f.article_id
  WHERE EXISTS (SELECT 1 FROM beside h WHERE h.param = f.param AND h.article_id = f.article_id AND (f.hint = 'NUMERIC' AND h.hint IN ('NUMERIC', 'FLOAT') OR f.hint = 'BOOLEAN' AND h.hint IN ('BOOLEAN', 'NUMERIC')))),
hits AS MATERIALIZED (SELECT 'exact' AS matcher, * FROM exact_hits UNION ALL SELECT 'proximity', * FROM proximity_hits),
scored AS MATERIALIZED (SELECT param, value_raw, article_id, sum(score * CASE matcher WHEN 'exact' THEN 1.0 ELSE 0.25 END) AS score FROM hits GROUP BY ALL)"""


def steps(*parts: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n"


MATCHED = steps(WINDOWS, CONSTRAINTS, PAIRS, SCORED)


def top(source: str, by: str, k: int) -> str:
    """The k best rows of each group, ties to the smaller article."""
    return f"(SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY round(score, 9) DESC, article_id)::INT AS rank FROM {source} z) y WHERE rank <= {k})"
