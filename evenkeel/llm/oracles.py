"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

_AZ = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"
_WORDS = r"list_filter(string_split_regex({}, '[\x20\x09-\x0D]+'), lambda x: x <> '')"

LINES = rf"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) AS pos FROM d),
k AS (SELECT *, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), {_AZ}) AS lkey FROM l),
m AS (SELECT lkey, min(doc_id) AS least FROM k WHERE length(lkey) >= 10 GROUP BY lkey HAVING count(DISTINCT doc_id) >= 2),
j AS (SELECT k.*, coalesce(k.doc_id <> m.least, false) AS lost FROM k LEFT JOIN m ON k.lkey = m.lkey)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE lost) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT lost), '')) AS kept_sha256
FROM j GROUP BY doc_id
"""

SUBSTRINGS = f"""
WITH d AS (SELECT doc_id, {_WORDS.format("coalesce(text, '')")} AS w FROM documents),
s AS (SELECT doc_id, unnest(range(1, len(w) - 33)) AS p, w FROM d WHERE len(w) >= 35),
k AS (SELECT doc_id, p, array_to_string(w[p:p + 34], ' ') AS win FROM s),
r AS (SELECT win FROM k GROUP BY win HAVING count(*) > 1),
b AS (SELECT doc_id, p AS begins, p FROM k WHERE win IN (SELECT win FROM r)),
t AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS p FROM d),
c AS (SELECT t.doc_id, t.p, t.word, max(b.begins) OVER (PARTITION BY t.doc_id ORDER BY t.p) AS latest
      FROM t LEFT JOIN b ON t.doc_id = b.doc_id AND t.p = b.p),
g AS (SELECT *, coalesce(p - latest <= 34, false) AS gone FROM c),
a AS (SELECT doc_id, count(*) AS n, count(*) FILTER (WHERE gone) AS r, string_agg(word, ' ' ORDER BY p) FILTER (WHERE NOT gone) AS kept
      FROM g GROUP BY doc_id)
SELECT d.doc_id, coalesce(a.n, 0) AS n_words, coalesce(a.r, 0) AS n_removed, sha256(coalesce(a.kept, '')) AS kept_sha256
FROM d LEFT JOIN a ON d.doc_id = a.doc_id
"""

JACCARD = f"""
WITH RECURSIVE d AS (SELECT doc_id, {_WORDS.format(f"translate(coalesce(text, ''), {_AZ})")} AS w FROM documents),
p AS (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 1, 2))) AS i FROM d WHERE len(w) > 0),
s AS (SELECT DISTINCT doc_id, array_to_string(CASE WHEN len(w) >= 3 THEN w[i:i + 2] ELSE w END, ' ') AS g FROM p),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
o AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (SELECT x, y FROM o JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * c >= 90 * (a.n + b.n - c)),
r AS (SELECT doc_id AS x, doc_id AS y FROM d UNION SELECT r.x, e.y FROM r JOIN e ON r.y = e.x)
SELECT d.doc_id, coalesce(max(n.n), 0) AS n_shingles, min(r.y) AS component_id
FROM d JOIN r ON r.x = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id GROUP BY d.doc_id
"""

_URL = r"'(?s)^.*?://([^/?#]*)([^?#]*)(\??[^#]*)'"
_HOST = f"translate(coalesce(regexp_extract({{0}}, {_URL}, 1), ''), {_AZ})"
_NODE = f"{_HOST} || '|' || regexp_extract({{0}}, {_URL}, 2) || '|' || regexp_extract({{0}}, {_URL}, 3)"

URLS = rf"""
WITH RECURSIVE rules AS (SELECT * FROM (VALUES ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'),
     ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')) v(verdict, rhost, rpath)),
tags AS (
  SELECT url, regexp_extract(t, '(?i)\bhref\s*=\s*["'']?([^"''>\s]+)', 1) AS target
  FROM (SELECT url, unnest(regexp_extract_all(html, '(?i)<link\b[^>]*\brel\s*=\s*["'']?canonical\b[^>]*>')) AS t FROM pages WHERE contains(url, '://'))
  UNION ALL
  SELECT url, regexp_extract(t, '(?i)\burl\s*=\s*["'']?([^"''>\s;]+)', 1)
  FROM (SELECT url, unnest(regexp_extract_all(html, '(?i)<meta\b[^>]*\bhttp-equiv\s*=\s*["'']?refresh\b[^>]*>')) AS t FROM pages WHERE contains(url, '://'))),
links AS (
  SELECT url, CASE WHEN regexp_matches(target, '^[A-Za-z][A-Za-z0-9+.-]*://') THEN target
    WHEN starts_with(target, '//') THEN regexp_extract(url, '(?s)^(.*?:)//', 1) || target
    WHEN starts_with(target, '/') THEN regexp_extract(url, '(?s)^(.*?://[^/?#]*)', 1) || target
    ELSE rtrim(regexp_extract(url, '(?s)^(.*?://[^/?#]*(?:/[^?#]*/|/)?)', 1), '/') || '/' || target END AS target
  FROM tags WHERE target <> ''),
edges AS (SELECT {_NODE.format("url")} AS u, {_NODE.format("target")} AS v FROM links),
both_ways AS (SELECT u, v FROM edges UNION SELECT v, u FROM edges),
reach AS (SELECT u AS x, u AS y FROM both_ways UNION SELECT r.x, b.v FROM reach r JOIN both_ways b ON r.y = b.u),
urls AS (SELECT DISTINCT url FROM (SELECT url FROM links UNION ALL SELECT target FROM links UNION ALL SELECT url FROM pages)),
parsed AS (SELECT url, {_HOST.format("url")} AS host, coalesce(regexp_extract(url, {_URL}, 2), '') AS path, {_NODE.format("url")} AS node FROM urls),
fits AS (SELECT p.url, arg_max(r.verdict, length(rhost) + length(rpath)) AS verdict, arg_max(rhost || rpath, length(rhost) + length(rpath)) AS rule
  FROM parsed p JOIN rules r ON (p.host = rhost OR ends_with(p.host, '.' || rhost)) AND starts_with(p.path, rpath) GROUP BY p.url),
said AS (SELECT DISTINCT p.node, f.verdict FROM parsed p JOIN fits f ON f.url = p.url
  WHERE p.url IN (SELECT url FROM links UNION ALL SELECT target FROM links)),
inherited AS (SELECT r.x AS node, min(s.verdict) AS verdict FROM reach r JOIN said s ON s.node = r.y GROUP BY r.x)
SELECT g.page_id, coalesce(p.host, '') AS host, coalesce(p.path, '') AS path, f.rule, coalesce(f.verdict, i.verdict, 'allow') AS verdict
FROM pages g LEFT JOIN parsed p ON p.url = g.url LEFT JOIN fits f ON f.url = g.url LEFT JOIN inherited i ON i.node = p.node AND p.host <> ''
"""

SQL = {"op5_url_rules": URLS, "op6_line_dedup": LINES, "op7_substring_dedup": SUBSTRINGS, "op10_jaccard_join": JACCARD}
