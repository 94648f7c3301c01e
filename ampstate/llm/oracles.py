"""SQL for the text queries that SQL can express, over whole tables."""

from __future__ import annotations

from ampstate.llm.urls import ALPHABET, ASIDE, RULES

LOW = "translate({0}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
NOT_BLANK = r"[^\x20\x09-\x0D]+"

MIXING = rf"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '{NOT_BLANK}')) AS BIGINT) AS size,
    -ln((CAST(('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), text, '')), 1, 12))::BIGINT AS DOUBLE) + 1) / 281474976710656.0)
    / (coalesce(greatest(1, floor(10 * length(regexp_replace(text, '[^\p{{L}}\p{{M}}]+', '', 'g')) / greatest(length(text), 1))), 1) / 10.0) AS key FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight FROM s),
r AS (SELECT *, row_number() OVER (ORDER BY 3 * source_size / weight, source NULLS LAST) AS place, 3 * source_size / weight AS ratio FROM w),
l AS (SELECT *, (CAST(sum(source_size) OVER () AS DOUBLE) - CAST(3 * coalesce(sum(source_size) OVER b, 0) AS DOUBLE)) / (sum(weight) OVER () - coalesce(sum(weight) OVER b, 0)) AS level
    FROM r WINDOW b AS (ORDER BY place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (SELECT source, source_size, least(CAST(3 * source_size AS DOUBLE), coalesce((SELECT level FROM l WHERE ratio >= level ORDER BY place LIMIT 1), 'infinity'::DOUBLE) * weight) AS target FROM l),
e AS (SELECT *, CASE WHEN source_size > 0 THEN least(floor(target / source_size), 3) ELSE 0 END AS epochs FROM t),
o AS (SELECT d.*, source_size, target, epochs, target - epochs * source_size AS rest, sum(size) OVER (PARTITION BY d.source ORDER BY key, doc_id NULLS FIRST) AS upto
    FROM d JOIN e ON d.source IS NOT DISTINCT FROM e.source),
p AS (SELECT *, upto <= rest AS fits, rest - coalesce(max(CASE WHEN upto <= rest THEN upto END) OVER (PARTITION BY source), 0) AS open FROM o),
f AS (SELECT *, CASE WHEN rest > 0 AND NOT fits AND open > 0 AND abs(size - open) < open THEN row_number() OVER (PARTITION BY source ORDER BY fits OR NOT (abs(size - open) < open), abs(size - open), key, doc_id NULLS FIRST) END AS n FROM p)
SELECT doc_id, size, source_size, target, CAST(size * (epochs + CASE WHEN (fits AND rest > 0) OR n = 1 THEN 1 ELSE 0 END) AS BIGINT) AS taken FROM f
"""

DECONTAMINATION = rf"""
WITH dw AS (SELECT doc_id, regexp_extract_all({LOW.format("coalesce(text, '')")}, '{WORD}') AS w FROM documents),
iw AS (SELECT item_id, regexp_extract_all({LOW.format("coalesce(text, '')")}, '{WORD}') AS w FROM benchmark),
ip AS (SELECT item_id, w, least(13, len(w)) AS l, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS i FROM iw WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, l, array_to_string(list_slice(w, i, i + l - 1), ' ') AS s FROM ip),
dp AS (SELECT doc_id, w, l, unnest(range(1, len(w) - l + 2)) AS i FROM dw, (SELECT DISTINCT l FROM win) AS x WHERE len(w) >= l),
hit AS (SELECT doc_id, i, d.l AS l, item_id FROM (SELECT doc_id, i, l, array_to_string(list_slice(w, i, i + l - 1), ' ') AS s FROM dp) AS d JOIN win ON win.l = d.l AND win.s = d.s),
cov AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + l)) AS p FROM hit) AS c GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n, string_agg(x, ',' ORDER BY x) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS x FROM hit) AS y GROUP BY doc_id)
SELECT dw.doc_id, len(w)::BIGINT AS n_words, coalesce(cov.n, 0)::BIGINT AS n_hit, coalesce(its.n, 0)::BIGINT AS n_items, sha256(coalesce(ids, '')) AS items_sha256,
    coalesce(cov.n, 0) > 0 AND 20 * coalesce(cov.n, 0) >= len(w) AS contaminated
FROM dw LEFT JOIN cov ON cov.doc_id = dw.doc_id LEFT JOIN its ON its.doc_id = dw.doc_id
"""


def url_filter() -> str:
    fits = ", ".join(f"CASE WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN {{'n': {len(h + p)}, 'rule': '{h + p}', 'verdict': '{v}'}} END" for h, p, v in RULES)
    size = len(ALPHABET) - 1
    ends = ALPHABET.replace("^", "")
    order = lambda n: f"o{n} AS (SELECT verdict, substr(gram, {3 - n}, {n}) AS x, substr(gram, 3, 1) AS c, sum(m) AS m FROM counts GROUP BY 1, 2, 3), t{n} AS (SELECT verdict, x, sum(m) AS t, count(*) AS k FROM o{n} GROUP BY 1, 2)"
    smooth = lambda n, below: f"CASE WHEN t{n}.t IS NULL THEN {below} ELSE (coalesce(o{n}.m, 0) + t{n}.k * {below}) / (t{n}.t + t{n}.k) END"
    level = lambda n, source, below: f"p{n} AS (SELECT g.verdict, g.two, g.c, {smooth(n, below)} AS p FROM {source} AS g LEFT JOIN o{n} ON o{n}.verdict = g.verdict AND o{n}.x = substr(g.two, {3 - n}, {n}) AND o{n}.c = g.c LEFT JOIN t{n} ON t{n}.verdict = g.verdict AND t{n}.x = substr(g.two, {3 - n}, {n}))"
    return rf"""
WITH u AS (SELECT page_id, {LOW.format("regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)', 1)")} AS host, regexp_extract(coalesce(url, ''), '(?s)^.*?://[^/?#]*([^?#]*)', 1) AS path,
    regexp_replace(regexp_replace({LOW.format("coalesce(url, '')")}, '[0-9]', '0', 'g'), '[^a-z0./:\-_?=&%#+]', '~', 'g') AS txt FROM pages),
v AS (SELECT *, list_max([{fits}]) AS hit FROM u),
r AS (SELECT page_id, host, path, txt, hit.rule AS rule, hit.verdict AS ruled, row_number() OVER () AS n, CAST(('0x' || substr(md5(txt), 1, 8))::BIGINT AS BIGINT) % {ASIDE} = 0 AS aside FROM v),
g AS (SELECT n, ruled, aside, substr(pad, i, 3) AS gram FROM (SELECT n, ruled, aside, '^^' || txt AS pad, unnest(range(1, length(txt) + 1)) AS i FROM r) AS x),
counts AS (SELECT ruled AS verdict, gram, count(*) AS m FROM g WHERE ruled IS NOT NULL AND NOT aside GROUP BY 1, 2),
grid AS (SELECT verdict, a || b AS two, c FROM (VALUES ('allow'), ('block')) AS s(verdict), (SELECT unnest(string_split('{ALPHABET}', '')) AS a) AS a, (SELECT unnest(string_split('{ALPHABET}', '')) AS b) AS b, (SELECT unnest(string_split('{ends}', '')) AS c) AS c),
{order(0)}, {order(1)}, {order(2)},
{level(0, "grid", repr(1.0 / size))}, {level(1, "(SELECT verdict, two, c, p FROM p0)", "g.p")}, {level(2, "(SELECT verdict, two, c, p FROM p1)", "g.p")},
model AS (SELECT two || c AS gram, sum(CASE verdict WHEN 'allow' THEN ln(p) ELSE -ln(p) END) AS score FROM p2 GROUP BY 1),
sc AS (SELECT n, avg(score) AS score FROM g JOIN model USING (gram) GROUP BY n),
side AS (SELECT ruled, avg(score) AS mean, greatest(avg(score * score) - avg(score) * avg(score), 1e-12) AS var FROM r JOIN sc USING (n) WHERE ruled IS NOT NULL AND (aside OR (SELECT count(DISTINCT ruled) FROM r JOIN sc USING (n) WHERE aside AND ruled IS NOT NULL) < 2) GROUP BY ruled),
cut AS (SELECT (a.mean * sqrt(b.var) + b.mean * sqrt(a.var)) / (sqrt(a.var) + sqrt(b.var)) AS cut FROM side AS a, side AS b WHERE a.ruled = 'allow' AND b.ruled = 'block')
SELECT page_id, host, path, rule, coalesce(ruled, CASE WHEN score < (SELECT cut FROM cut) THEN 'block' ELSE 'allow' END) AS verdict FROM r LEFT JOIN sc USING (n)
"""
