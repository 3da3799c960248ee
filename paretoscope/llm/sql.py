"""DuckDB SQL with the same results as the queries of this package, where SQL can express them."""

from __future__ import annotations

from .quality_rules import BOILERPLATE, LETTER, MARKS, NAVIGATION, RUN, SYMBOLS, LineRules
from .url_filters import ADDRESS, DAYS, FIRST_DAY

W = r"[\x20\x09-\x0D]"


def _count(x: str, chars: str) -> str:
    return f"length({x}) - length(translate({x}, '{chars}', ''))"


def quality_rules_sql(source: str = "documents", rules: LineRules | None = None) -> str:
    """A query with the columns of op3, over a relation with doc_id and text."""
    r = rules or LineRules()
    phrase = " OR ".join(f"contains(lower(l), '{p}')" for p in BOILERPLATE)
    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM {source}),
w AS (SELECT doc_id, list_filter(regexp_split_to_array(t, '{W}+'), lambda x: x <> '') AS w FROM d),
e AS (SELECT doc_id, unnest(w) AS x, generate_subscripts(w, 1) AS i FROM w),
g AS (SELECT doc_id, i, x || ' ' || lead(x, 1) OVER o || ' ' || lead(x, 2) OVER o AS g FROM e
      WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM g WHERE g IS NOT NULL) WHERE n > 1),
c AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM r, (SELECT unnest([0, 1, 2]) AS k) GROUP BY doc_id),
l AS (SELECT doc_id, unnest(string_split(t, chr(10))) AS l FROM d),
m AS (SELECT doc_id, l, length(l) AS len, length(regexp_replace(l, '{W}', '', 'g')) AS chars,
             len(list_filter(regexp_split_to_array(l, '{W}+'), lambda x: x <> '')) AS n,
             {_count("l", SYMBOLS)} AS symbols, {_count("l", NAVIGATION)} AS marks, {_count("l", "!")} AS shouts,
             {_count("l", MARKS)} AS points, regexp_matches(l, '{RUN}') AS run, regexp_matches(l, '{LETTER}') AS letter,
             ({phrase}) AS phrase FROM l),
f AS (SELECT doc_id, l, chars, chars > 0 AND (symbols * 100 > chars * {r.max_symbol_percent}
             OR (marks >= {r.navigation_marks} AND marks * {r.words_per_mark} >= n)
             OR shouts * 100 > n * {r.max_shout_percent} OR (run AND points * 100 > n * {r.max_marks_percent}) OR NOT letter OR (phrase AND len <= {r.boilerplate_chars})) AS failed FROM m),
s AS (SELECT doc_id, coalesce(sum(chars) FILTER (WHERE failed), 0) AS removed,
             count(*) FILTER (WHERE chars > 0) - count(DISTINCT l) FILTER (WHERE chars > 0) AS n_dup_lines FROM f GROUP BY doc_id),
a AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, length(regexp_replace(t, '{W}', '', 'g'))::BIGINT AS word_chars,
             ({_count("t", SYMBOLS)})::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
             coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, removed
      FROM d JOIN w USING (doc_id) JOIN s USING (doc_id) LEFT JOIN c USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < {r.min_words} OR n_repeat_words * 100 > n_words * {r.max_repeat_percent} AS base_failed,
       NOT (n_words < {r.min_words} OR n_repeat_words * 100 > n_words * {r.max_repeat_percent})
         AND removed * 100 <= word_chars * {r.max_removed_percent} AS kept
FROM a"""


def _number(x: str, salt: str) -> str:
    return f"('0x' || substr(md5('{salt}' || {x}), 1, 6))::INT"


URL_FILTERS = f"""
WITH c AS (SELECT page_id, url, DATE '{FIRST_DAY}' + (page_id * 37 % {DAYS})::INT AS fetched,
                  nullif(regexp_replace(lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?(\\[[^\\]/?#]*\\]|[^/?#:\\[\\]]+)', 1)), '[.]+$', ''), '') AS host FROM pages),
h AS (SELECT DISTINCT host AS p FROM c WHERE host IS NOT NULL),
n AS (SELECT p FROM h UNION SELECT array_to_string(string_split(p, '.')[2:], '.') FROM h WHERE len(string_split(p, '.')) > 2),
l AS (SELECT p, {_number("p", "start")} % 400 AS d, 20 + {_number("p", "span")} % 200 AS w,
             ['adult', 'malware', 'spam'][1 + {_number("p", "kind")} % 3] AS category FROM n WHERE {_number("p", "listed")} % 3 = 0),
i AS (SELECT p, category, d AS since, d + w AS until FROM l UNION ALL SELECT p, category, d + w + 90, 100000 FROM l),
t AS (SELECT *, regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]+/([^/?#]+)', 1) AS first, string_split(host, '.') AS labels FROM c),
m AS (SELECT page_id, 0 AS place, host || '/' || first AS p, fetched FROM t WHERE first <> ''
      UNION ALL SELECT page_id, k, array_to_string(labels[k:], '.'), fetched FROM
          (SELECT *, unnest(range(1, CASE WHEN regexp_matches(host, '{ADDRESS}') THEN 2 ELSE greatest(len(labels), 2) END)) AS k FROM t)),
b AS (SELECT page_id, arg_min(p, place) AS p, arg_min(category, place) AS category FROM m JOIN i USING (p)
      WHERE fetched - DATE '{FIRST_DAY}' >= since AND fetched - DATE '{FIRST_DAY}' < until GROUP BY page_id)
SELECT c.page_id, host, strftime(fetched, '%Y-%m-%d') AS fetched, b.p AS pattern, category, b.p IS NOT NULL AS blocked
FROM c LEFT JOIN b USING (page_id)"""


ORACLES = {"op2_url_filters": URL_FILTERS, "op3_quality_rules": quality_rules_sql()}
