"""SQL that must give the rows of the queries that SQL can express."""

from __future__ import annotations

from .url_filter import BELOW, CUT, FIRST, GRID, LAST, LEAST_WEIGHT, MOST_WEIGHT, RULES, SUFFIXES, UNKNOWN

_BLANK = "'[\\x20\\x09-\\x0D]+'"
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def _words(text: str) -> str:
    return f"list_filter(string_split_regex({text}, {_BLANK}), lambda x: x <> '')"


def near_duplicates(words: int = 4, percent: int = 80) -> str:
    low = f"translate(coalesce(text, ''), '{_UPPER}', '{_UPPER.lower()}')"
    grams = f"CASE WHEN len(w) >= {words} THEN list_transform(range(1, len(w) - {words - 2}), lambda i: array_to_string(w[i:i + {words - 1}], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END"
    return f"""
    WITH RECURSIVE d AS (SELECT doc_id, {_words(low)} AS w FROM documents),
    s AS MATERIALIZED (SELECT DISTINCT doc_id, unnest({grams}) AS g FROM d),
    n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
    p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
    e AS MATERIALIZED (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * shared >= {percent} * (x.n + y.n - shared)),
    l AS MATERIALIZED (SELECT a, b FROM e UNION SELECT b, a FROM e),
    r(doc_id, other) AS (SELECT doc_id, doc_id FROM d UNION SELECT r.doc_id, l.b FROM r JOIN l ON l.a = r.other)
    SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id, c.component_id = d.doc_id AS kept
    FROM d LEFT JOIN n ON n.doc_id = d.doc_id JOIN (SELECT doc_id, min(other) AS component_id FROM r GROUP BY doc_id) c ON c.doc_id = d.doc_id"""


def repeated_windows(length: int = 20) -> str:
    return f"""
    WITH d AS MATERIALIZED (SELECT doc_id, {_words("coalesce(text, '')")} AS w FROM documents),
    p AS MATERIALIZED (SELECT doc_id, i AS pos, w[i] AS word, CASE WHEN i + {length - 1} <= len(w) THEN array_to_string(w[i:i + {length - 1}], ' ') END AS win FROM d, unnest(range(1, len(w) + 1)) t(i)),
    f AS (SELECT doc_id, pos, word, win IS NOT NULL AND row_number() OVER (PARTITION BY win ORDER BY doc_id, pos) > 1 AS again FROM p),
    c AS (SELECT doc_id, pos, word, max(again) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN {length - 1} PRECEDING AND CURRENT ROW) AS gone FROM f),
    k AS (SELECT doc_id, count(*) FILTER (gone) AS n_removed, coalesce(string_agg(word, ' ' ORDER BY pos) FILTER (NOT gone), '') AS kept FROM c GROUP BY doc_id)
    SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN k ON k.doc_id = d.doc_id"""


def url_filter(rules: tuple = RULES, cut: float = CUT) -> str:
    hits = " UNION ALL ".join(f"SELECT page_id, '{h + p}' AS rule, '{v}' AS verdict FROM a WHERE (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}')" for h, p, v in rules)

    listed = ", ".join(f"'{x}'" for x in SUFFIXES)
    last = lambda n: f"array_to_string(list_slice(string_split(host, '.'), greatest(1, len(string_split(host, '.')) - {n - 1}), len(string_split(host, '.'))), '.')"

    def weight(level: str) -> str:
        return f"""(SELECT CASE WHEN coalesce(sum(n), 0) = 0 OR count(*) < 2 OR sum(good) = 0 OR sum(good) = sum(n) OR sum(n) - sum(n * n) / sum(n) - (count(*) - 1) <= 0 OR max(x) <= 0 THEN {MOST_WEIGHT} ELSE least({MOST_WEIGHT}, greatest({LEAST_WEIGHT}, 1 / max(x) - 1)) END
        FROM (SELECT n, good, (sum(n * (good / n - m) * (good / n - m)) OVER () / (m * (1 - m)) - (count(*) OVER () - 1)) / (t - q / t - (count(*) OVER () - 1)) AS x FROM (SELECT CAST(n AS DOUBLE) AS n, CAST(good AS DOUBLE) AS good, CAST(sum(good) OVER () AS DOUBLE) / sum(n) OVER () AS m, CAST(sum(n) OVER () AS DOUBLE) AS t, CAST(sum(n * n) OVER () AS DOUBLE) AS q FROM {level} WHERE n > 0)))"""

    return f"""
    WITH u AS (SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
    a AS MATERIALIZED (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*', 0), '{_UPPER}', '{_UPPER.lower()}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
    o AS (SELECT doc_id, CAST(floor(avg(quality)) AS INTEGER) AS good FROM labels WHERE quality IS NOT NULL GROUP BY doc_id),
    hosts AS MATERIALIZED (SELECT host, count(good) AS n, coalesce(sum(good), 0) AS good FROM a LEFT JOIN o ON o.doc_id = a.page_id GROUP BY host),
    parts AS (SELECT host, CAST(n AS DOUBLE) AS n, CAST(good AS DOUBLE) AS good, string_split(host, '.') AS l, {last(2)} IN ({listed}) AS listed, regexp_matches(host, '^[0-9.]+(:[0-9]+)?$') AS digits FROM hosts),
    h AS MATERIALIZED (SELECT host, n, good, CASE WHEN digits THEN host WHEN listed THEN {last(3)} ELSE {last(2)} END AS domain, CASE WHEN digits THEN '0-9' WHEN listed THEN {last(2)} ELSE {last(1)} END AS suffix FROM parts),
    dom AS MATERIALIZED (SELECT domain, suffix, sum(n) AS n, sum(good) AS good FROM h GROUP BY ALL),
    suf AS MATERIALIZED (SELECT suffix, sum(n) AS n, sum(good) AS good FROM dom GROUP BY ALL),
    w AS MATERIALIZED (SELECT {weight("suf")} AS w0, {weight("dom")} AS w1, {weight("h")} AS w2, (SELECT CASE WHEN sum(n) > 0 THEN sum(good) / sum(n) ELSE {UNKNOWN} END FROM suf) AS m),
    s1 AS (SELECT suffix, (good + w0 * m) / (n + w0) AS sm FROM suf, w),
    d1 AS (SELECT domain, dom.suffix, (good + w1 * sm) / (n + w1) AS dm FROM dom JOIN s1 USING (suffix), w),
    h1 AS (SELECT host, good + w2 * dm AS x, n - good + w2 * (1 - dm) AS y FROM h JOIN d1 USING (domain, suffix), w),
    beta AS MATERIALIZED (SELECT DISTINCT x, y, ln(x / y) AS mode, sqrt(1 / x + 1 / y) * {GRID} AS spread, x * ln(x / (x + y)) + y * ln(y / (x + y)) AS peak FROM h1 WHERE x > 0 AND y > 0),
    mass AS (SELECT x, y, k, mode, spread, exp(-x * ln(1 + exp(-(mode + k * spread))) - y * ln(1 + exp(mode + k * spread)) - peak) AS m FROM beta, range({FIRST}, {LAST} + 1) t(k)),
    sums AS (SELECT *, sum(m) OVER (PARTITION BY x, y ORDER BY k) AS upto, sum(m) OVER (PARTITION BY x, y) AS total FROM mass),
    cell AS (SELECT x, y, min_by(1 / (1 + exp(-(mode + (k + ({BELOW} * total - (upto - m)) / m - 0.5) * spread))), k) AS bound FROM sums WHERE upto >= {BELOW} * total GROUP BY x, y),
    rep AS MATERIALIZED (SELECT host, CASE WHEN h1.x <= 0 THEN 0 WHEN h1.y <= 0 THEN 1 ELSE bound END AS bound FROM h1 LEFT JOIN cell ON cell.x = h1.x AND cell.y = h1.y),
    hit AS (SELECT page_id, arg_max(rule, length(rule)) AS rule, arg_max(verdict, length(rule)) AS verdict FROM ({hits}) GROUP BY page_id)
    SELECT a.page_id, a.host, a.path, hit.rule, coalesce(hit.verdict, CASE WHEN bound >= {cut} THEN 'allow' ELSE 'block' END) AS verdict, round(bound, 6) AS bound
    FROM a JOIN rep USING (host) LEFT JOIN hit ON hit.page_id = a.page_id"""
