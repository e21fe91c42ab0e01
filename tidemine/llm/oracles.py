"""SQL for DuckDB that gives the rows of the queries that SQL can express."""

from __future__ import annotations

from tidemine.llm.line_rules import BOILERPLATE, MIN_WORDS, MOST_LOST, MOST_REPEATED_PERCENT
from tidemine.llm.url_rules import SPAM_PATHS, SPAM_PHRASES, SPAM_WORDS

_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = "list_filter(string_split_regex(" + _LOWER.format("coalesce(text, '')") + r", '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '')"
_BLANKS = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"


def _count(text: str, part: str) -> str:
    return f"((length({text}) - length(replace({text}, '{part}', ''))) / {len(part)})"


_SYMBOLS = " + ".join(_count("{0}", c) for c in "#*$%&|<>")
_SAYS = " OR ".join(f"contains(lower(line), '{p}')" for p in BOILERPLATE)
_FAILS = (
    r"(NOT regexp_matches(line, '[.!?:;…。！？]') OR ("
    + f"({_SYMBOLS.format('line')}) * 10 >= length(line) AND regexp_matches(line, '[#*$%&|<>]')) OR (contains(line, '!!') AND {_count('line', '!!')} * 4 > {_count('line', ' ')} + 1)"
    + f" OR ({_count('line', '|')} >= 2 AND {_count('line', '|')} * 4 >= {_count('line', ' ')}) OR {_SAYS})"
)

OP1 = rf"""
WITH d AS (SELECT row_number() OVER () rid, doc_id, coalesce(text, '') text FROM documents),
w AS (SELECT rid, list_filter(string_split_regex(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') w FROM d),
v AS (SELECT rid, i, array_to_string(w[i:i + 4], ' ') win FROM (SELECT rid, w, unnest(range(1, len(w) - 3)) i FROM w)),
r AS (SELECT rid, count(DISTINCT p) n_repeat_words FROM (SELECT rid, unnest(range(i, i + 5)) p FROM (SELECT *, count(*) OVER (PARTITION BY rid, win) c FROM v) WHERE c > 1) GROUP BY rid),
l AS (SELECT rid, unnest(string_split(text, chr(10))) line, generate_subscripts(string_split(text, chr(10)), 1) pos FROM d),
j AS (SELECT *, regexp_matches(line, '[^\x20\x09-\x0D]') worded FROM l),
f AS (SELECT *, worded AND {_FAILS} fails FROM j),
s AS (SELECT rid, count(*) FILTER (worded) - count(DISTINCT line) FILTER (worded) n_dup_lines, count(*) FILTER (fails) n_lines_removed, length(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT fails), '')) rest FROM f GROUP BY rid),
a AS (SELECT doc_id, len(w) n_words, length(array_to_string(w, '')) word_chars, CAST({_SYMBOLS.format('text')} AS BIGINT) n_symbols, n_dup_lines, coalesce(n_repeat_words, 0) n_repeat_words, n_lines_removed, CASE WHEN length(text) > 0 THEN 1 - rest / length(text) ELSE 0.0 END lost FROM d JOIN w USING (rid) JOIN s USING (rid) LEFT JOIN r USING (rid)),
b AS (SELECT *, n_words < {MIN_WORDS} OR n_repeat_words * 100 > n_words * {MOST_REPEATED_PERCENT} base_failed FROM a)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND lost <= {MOST_LOST} kept, n_lines_removed FROM b
"""

OP7 = f"""
WITH d AS (SELECT row_number() OVER () rid, doc_id, string_split(coalesce(text, ''), chr(10)) lines FROM documents),
l AS (SELECT rid, doc_id, unnest(lines) line, generate_subscripts(lines, 1) pos FROM d),
k AS (SELECT *, {_LOWER.format(f"trim(line, {_BLANKS})")} AS "key" FROM l),
r AS (SELECT "key", max(doc_id) keeper FROM (SELECT DISTINCT rid, doc_id, "key" FROM k WHERE length("key") >= 20) GROUP BY "key" HAVING count(*) >= 3)
SELECT doc_id, count(*) n_lines, count(*) FILTER (keeper IS NOT NULL AND keeper <> doc_id) n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (keeper IS NULL OR keeper = doc_id), '')) kept_sha256
FROM k LEFT JOIN r USING ("key") GROUP BY rid, doc_id
"""

OP8 = f"""
WITH b AS (SELECT CAST(item_id AS VARCHAR) item_id, {_WORDS} w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(len(w), 13) width, array_to_string(w[i:i + least(len(w), 13) - 1], ' ') win FROM (SELECT item_id, w, unnest(range(1, len(w) - least(len(w), 13) + 2)) i FROM b WHERE len(w) > 0)),
d AS (SELECT row_number() OVER () rid, doc_id, {_WORDS} w FROM documents),
p AS (SELECT rid, w, width, unnest(range(1, len(w) - width + 2)) i FROM d, (SELECT DISTINCT width FROM bw)),
h AS (SELECT rid, i, p.width, item_id FROM p JOIN bw ON p.width = bw.width AND win = array_to_string(w[i:i + p.width - 1], ' ')),
c AS (SELECT rid, count(DISTINCT q) n_hit FROM (SELECT rid, unnest(range(i, i + width)) q FROM h) GROUP BY rid),
t AS (SELECT rid, count(*) n_items, string_agg(item_id, ',' ORDER BY item_id) ids FROM (SELECT DISTINCT rid, item_id FROM h) GROUP BY rid)
SELECT doc_id, len(w) n_words, coalesce(n_hit, 0) n_hit, coalesce(n_items, 0) n_items, sha256(coalesce(ids, '')) items_sha256,
  coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) contaminated
FROM d LEFT JOIN c USING (rid) LEFT JOIN t USING (rid)
"""

OP9 = f"""
WITH u AS (SELECT page_id, {_LOWER.format("coalesce(regexp_extract(url, '://([^/?#]*)', 1), '')")} host, coalesce(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '') path FROM pages),
r AS (SELECT *, CASE
  WHEN (host = 'example.net' OR host LIKE '%.example.net') AND starts_with(path, '/en/') THEN 'example.net/en/'
  WHEN (host = 'example.com' OR host LIKE '%.example.com') AND starts_with(path, '/de/') THEN 'example.com/de/'
  WHEN (host = 'org' OR host LIKE '%.org') AND starts_with(path, '/fr/') THEN 'org/fr/'
  WHEN (host = 'net' OR host LIKE '%.net') AND starts_with(path, '/') THEN 'net/' END AS rule FROM u)
SELECT page_id, host, path, rule, CASE WHEN rule IN ('net/', 'example.com/de/') THEN 'block' WHEN rule IS NOT NULL THEN 'allow'
  WHEN regexp_matches(host, '(^|[^a-z0-9])({"|".join((*SPAM_WORDS, *SPAM_PHRASES))})([^a-z0-9]|$)') THEN 'block'
  WHEN regexp_matches(host || path, '^[^/]*(/[^/]+)*/({"|".join("/".join(w) for w in SPAM_PATHS)})([^A-Za-z0-9]|$)') THEN 'block' ELSE 'allow' END verdict FROM r
"""

ORACLES = {"op1_quality_rules": OP1, "op7_line_dedup": OP7, "op8_decontamination": OP8, "op9_url_filter": OP9}
