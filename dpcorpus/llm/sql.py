"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

from dpcorpus.llm.host_rules import Rules
from dpcorpus.llm.licenses import TEMPLATES

LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
BLANKS = "chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)"
ALNUM = r"[0-9a-z\x{80}-\x{10FFFF}]+"
WORD = r"[^\x20\x09-\x0D]+"


def licenses(min_dice: float = 0.8) -> str:
    rows = ", ".join("('{}', '{}')".format(k, v.replace("'", "''")) for k, v in TEMPLATES.items())
    def words(x: str) -> str:
        return f"regexp_extract_all({LOWER.format(x)}, '{ALNUM}')"

    pairs = "list_distinct(list_transform(range(1, greatest(len(w), 1)), lambda i: w[i] || ' ' || w[i + 1]))"
    return f"""
WITH t AS (SELECT license_id, {words("body")} AS w FROM (VALUES {rows}) v(license_id, body)),
tp AS (SELECT license_id, {pairs} AS p FROM t),
ex AS (SELECT license_id, len(p) AS t_size, unnest(p) AS pair FROM tp),
u AS (SELECT doc_id, text, unnest(range(len(string_split(text, chr(10))))) AS unit, unnest(string_split(text, chr(10))) AS body
      FROM (SELECT DISTINCT doc_id, coalesce(text, '') AS text FROM documents)
      UNION ALL SELECT DISTINCT doc_id, text, -1, text FROM documents WHERE contains(text, chr(10))),
uw AS (SELECT doc_id, text, unit, {words("body")} AS w FROM u),
up AS (SELECT doc_id, text, unit, {pairs} AS p FROM uw),
ue AS (SELECT doc_id, text, unit, len(p) AS size, unnest(p) AS pair FROM up),
s AS (SELECT doc_id, text, unit, license_id, 2.0 * count(*) / (any_value(size) + any_value(t_size)) AS dice
      FROM ue JOIN ex USING (pair) GROUP BY ALL)
SELECT doc_id, license_id, round(max(dice), 6) AS dice, count(*) AS n_units, min(unit) < 0 AS whole_text
FROM s WHERE dice >= {min_dice} GROUP BY doc_id, text, license_id"""


def lines(min_docs: int = 10, min_chars: int = 1) -> str:
    return f"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, unnest(ls) AS line, unnest(range(len(ls))) AS pos FROM d),
k AS (SELECT *, {LOWER.format(f"trim(line, {BLANKS})")} AS key FROM l),
c AS (SELECT key FROM k WHERE length(key) >= {min_chars} GROUP BY key HAVING count(DISTINCT doc_id) >= {min_docs})
SELECT k.doc_id, count(*) AS n_lines, count(c.key) AS n_dropped,
       sha256(coalesce(string_agg(CASE WHEN c.key IS NULL THEN line END, chr(10) ORDER BY pos), '')) AS kept_sha256
FROM k LEFT JOIN c USING (key) GROUP BY k.doc_id"""


def contamination(window: int = 10) -> str:
    words = f"regexp_extract_all({LOWER.format("coalesce(text, '')")}, '{ALNUM}')"
    return f"""
WITH i AS (SELECT coalesce(CAST(item_id AS VARCHAR), '') AS item, {words} AS w FROM benchmark),
iw AS (SELECT item, least(len(w), {window}) AS n, unnest(range(1, greatest(len(w) - {window}, 0) + 2)) AS s, w FROM i WHERE len(w) > 0),
win AS (SELECT DISTINCT item, n, array_to_string(w[s:s + n - 1], ' ') AS body FROM iw),
d AS (SELECT doc_id, {words} AS w FROM documents),
dw AS (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS s FROM d, (SELECT DISTINCT n FROM win)),
h AS (SELECT doc_id, s, n, item FROM (SELECT doc_id, s, n, array_to_string(w[s:s + n - 1], ' ') AS body FROM dw) JOIN win USING (n, body)),
p AS (SELECT doc_id, count(DISTINCT x) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS x FROM h) GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM h) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN p USING (doc_id) LEFT JOIN it USING (doc_id)"""


def host_rules(rules: Rules | None = None) -> str:
    r = rules or Rules()
    return f"""
WITH w AS (SELECT doc_id, source, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '{WORD}') AS ws,
                  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: trim(x, {BLANKS}) <> '') AS ls FROM documents),
g AS (SELECT doc_id, unnest(range(1, len(ws) - 1)) AS p, ws FROM w),
g3 AS (SELECT doc_id, p, count(*) OVER (PARTITION BY doc_id, ws[p], ws[p + 1], ws[p + 2]) AS n FROM g),
rep AS (SELECT doc_id, count(DISTINCT x) AS n_repeat_words FROM (SELECT doc_id, unnest([p, p + 1, p + 2]) AS x FROM g3 WHERE n > 1) GROUP BY doc_id),
m AS (SELECT doc_id, source, CAST(len(ws) AS BIGINT) AS n_words, CAST(length(translate(text, {BLANKS}, '')) AS BIGINT) AS word_chars,
             CAST(length(text) - length(translate(text, '#*$%&|<>', '')) AS BIGINT) AS n_symbols,
             CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words
      FROM w LEFT JOIN rep USING (doc_id)),
b AS (SELECT *, n_words < {r.min_words} OR 100 * n_repeat_words > {r.max_repeat_percent} * n_words AS base_failed FROM m),
f AS (SELECT *, base_failed OR (n_words > 0 AND (word_chars < {r.min_mean_word} * n_words OR word_chars > {r.max_mean_word} * n_words))
             OR n_symbols > {r.max_symbol_ratio} * n_words OR n_dup_lines > {r.max_dup_line_ratio} * n_words AS failed FROM b),
h AS (SELECT source, CAST(count(*) AS DOUBLE) AS n, CAST(count(*) FILTER (WHERE failed) AS DOUBLE) AS x FROM f GROUP BY source),
s AS (SELECT sum(n) AS n, least(greatest(sum(x) / sum(n), 1e-6), 1 - 1e-6) AS mu, sum(x * x / n) AS ff, count(*) AS k FROM h),
v AS (SELECT n, mu, (ff - n * mu * mu) / n - mu * (1 - mu) * k / n AS btw FROM s),
p AS (SELECT mu, least(greatest(CASE WHEN btw <= 0 THEN n ELSE mu * (1 - mu) / btw - 1 END, 1), greatest(n, 1)) AS strength FROM v),
hr AS (SELECT source, n, mu, strength, (x + mu * strength) / (n + strength) AS rate FROM h, p),
hv AS (SELECT source, rate - {r.host_deviations} * sqrt(rate * (1 - rate) / (n + strength + 1)) > {r.host_odds} * mu / (1 - mu + {r.host_odds} * mu) AS rejected FROM hr)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND NOT rejected AS kept
FROM f JOIN hv ON f.source IS NOT DISTINCT FROM hv.source"""
