"""The same results as SQL text for DuckDB, by plain definitions, where SQL can express them."""

from __future__ import annotations

from . import quality, urls

_UP, _LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORDS = r"regexp_extract_all(COALESCE(text, ''), '[^\x20\x09-\x0D]+')"

OP3 = """WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, hex(encode(COALESCE(text, ''))) AS h FROM documents),
w AS (SELECT doc_id, s, substr(h, 2 * s + 1, 200) AS g FROM (SELECT doc_id, h, unnest(range(0, length(h) // 2 - 99)) AS s FROM d WHERE length(h) >= 200)),
r AS MATERIALIZED (SELECT doc_id, s FROM w QUALIFY row_number() OVER (PARTITION BY g ORDER BY doc_id, s) > 1),
f AS (SELECT doc_id, s, CASE WHEN s > lag(s) OVER (PARTITION BY doc_id ORDER BY s) + 100 OR lag(s) OVER (PARTITION BY doc_id ORDER BY s) IS NULL THEN 1 ELSE 0 END AS fresh FROM r),
p AS MATERIALIZED (SELECT doc_id, min(s) AS lo, max(s) + 100 AS hi FROM (SELECT doc_id, s, sum(fresh) OVER (PARTITION BY doc_id ORDER BY s) AS k FROM f) GROUP BY doc_id, k),
gaps AS (SELECT doc_id, lag(hi, 1, 0) OVER (PARTITION BY doc_id ORDER BY lo) AS a, lo AS b FROM p UNION ALL SELECT doc_id, max(hi), 1000000000 FROM p GROUP BY doc_id),
kept AS (SELECT doc_id, string_agg(substr(h, 2 * a + 1, 2 * (b - a)), '' ORDER BY a) AS k FROM gaps JOIN d USING (doc_id) GROUP BY doc_id)
SELECT d.doc_id, length(h) // 2 AS n_bytes, CAST(COALESCE(n, 0) AS BIGINT) AS n_removed, CAST(COALESCE(c, 0) AS BIGINT) AS n_spans, sha256(unhex(COALESCE(k, h))) AS kept_sha256
FROM d LEFT JOIN (SELECT doc_id, sum(hi - lo) AS n, count(*) AS c FROM p GROUP BY doc_id) USING (doc_id) LEFT JOIN kept USING (doc_id)"""

OP4 = f"""WITH t AS MATERIALIZED (SELECT doc_id, pos, w FROM (SELECT doc_id, unnest(ws) AS w, unnest(range(1, len(ws) + 1)) AS pos FROM (SELECT doc_id, {_WORDS.replace("text", f"translate(text, '{_UP}', '{_LOW}')")} AS ws FROM documents))),
g AS MATERIALIZED (SELECT doc_id, pos, w AS g1, lag(w) OVER o || ' ' || w AS g2, lag(w, 2) OVER o || ' ' || lag(w) OVER o || ' ' || w AS g3, lag(w) OVER o AS c1, lag(w, 2) OVER o || ' ' || lag(w) OVER o AS c2 FROM t WINDOW o AS (PARTITION BY doc_id ORDER BY pos)),
n AS (SELECT doc_id, g, count(*) AS own FROM (SELECT doc_id, unnest([g1, g2, g3]) AS g FROM g) WHERE g IS NOT NULL GROUP BY ALL),
rest AS MATERIALIZED (SELECT doc_id, g, sum(own) OVER (PARTITION BY g) - own AS n FROM n),
size AS (SELECT doc_id, sum(count(*)) OVER () - count(*) AS others FROM t GROUP BY doc_id),
v AS (SELECT g.doc_id, CASE WHEN r1.n > 0 THEN r1.n ELSE 0.5 END / greatest(others, 1) AS v1, g2, g3, r2.n AS n2, r3.n AS n3, k1.n AS m1, k2.n AS m2
 FROM g JOIN size USING (doc_id) JOIN rest r1 ON r1.doc_id = g.doc_id AND r1.g = g1 LEFT JOIN rest r2 ON r2.doc_id = g.doc_id AND r2.g = g2 LEFT JOIN rest r3 ON r3.doc_id = g.doc_id AND r3.g = g3 LEFT JOIN rest k1 ON k1.doc_id = g.doc_id AND k1.g = c1 LEFT JOIN rest k2 ON k2.doc_id = g.doc_id AND k2.g = c2),
u AS (SELECT *, CASE WHEN g2 IS NULL THEN v1 WHEN n2 > 0 THEN n2 / greatest(m1, 1) ELSE 0.4 * v1 END AS v2 FROM v),
s AS (SELECT doc_id, count(*) AS k, sum(ln(CASE WHEN g3 IS NULL THEN v2 WHEN n3 > 0 THEN n3 / greatest(m2, 1) ELSE 0.4 * v2 END)) AS x FROM u GROUP BY doc_id)
SELECT d.doc_id, CAST(COALESCE(k, 0) AS BIGINT) AS n_tokens, round(COALESCE(x, 0.0), 6) AS log_score, round(x / k, 6) AS mean_log_score FROM documents d LEFT JOIN s USING (doc_id)"""

OP5 = f"""WITH RECURSIVE t AS (SELECT doc_id, {_WORDS.replace("text", f"translate(text, '{_UP}', '{_LOW}')")} AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(w[k:k + 4], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS k FROM t WHERE len(w) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
l AS MATERIALIZED (SELECT a, b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS i FROM s x JOIN s y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY ALL) JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * i >= 75 * (p.n + q.n - i)),
sides AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
reach(a, b) AS (SELECT a, b FROM sides UNION SELECT reach.a, sides.b FROM reach JOIN sides ON reach.b = sides.a),
c AS (SELECT a, least(a, min(b)) AS c FROM reach GROUP BY a)
SELECT d.doc_id, CAST(COALESCE(n.n, 0) AS BIGINT) AS n_shingles, COALESCE(c.c, d.doc_id) AS component_id, d.doc_id = COALESCE(c.c, d.doc_id) AS kept FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN c ON c.a = d.doc_id"""


def _distance(counts: str, prefix: str) -> str:
    return f"""(SELECT l.lang AS ref, x.doc_id, sqrt(greatest(0.0, sum(CASE WHEN x.p > 0 THEN x.p * log2(x.p / ((x.p + l.q) / 2)) ELSE 0.0 END + CASE WHEN l.q > 0 THEN l.q * log2(l.q / ((x.p + l.q) / 2)) ELSE 0.0 END) / 2)) AS js
 FROM (SELECT doc_id, k, n / sum(n) OVER (PARTITION BY doc_id) AS p FROM {counts}) x JOIN (SELECT lang, k, sum(n) / greatest(sum(sum(n)) OVER (PARTITION BY lang), 1) AS q FROM {counts} WHERE lang IS NOT NULL AND doc_id IN (SELECT doc_id FROM good) GROUP BY lang, k) l ON l.k = x.k WHERE x.p IS NOT NULL AND NOT isnan(x.p) GROUP BY ALL) {prefix}"""


_LIST = "[" + ", ".join("'" + w + "'" for w in quality.WORDS) + "]"
OP7 = rf"""WITH d AS MATERIALIZED (SELECT doc_id, lang, COALESCE(text, '') AS text, {_WORDS} AS w FROM documents),
g AS (SELECT doc_id, k, md5(array_to_string(w[k:k + 7], ' ')) AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 6)) AS k FROM d WHERE len(w) > 8)),
tw AS (SELECT doc_id, k FROM g QUALIFY count(*) OVER (PARTITION BY doc_id, g) > 1),
rep AS (SELECT doc_id, sum(least(8, COALESCE(nxt - k, 8))) AS n FROM (SELECT doc_id, k, lead(k) OVER (PARTITION BY doc_id ORDER BY k) AS nxt FROM tw) GROUP BY doc_id),
b AS MATERIALIZED (SELECT doc_id, lang, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(text) AS n_chars, len(regexp_extract_all(text, '[#*$%&|<>]')) AS n_symbols,
 len(list_filter(str_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]'))) - len(list_distinct(list_filter(str_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))) AS n_dup_lines, COALESCE(rep.n, 0) AS n_repeat_words,
 len(regexp_extract_all(text, '[0-9]')) AS digit, len(regexp_extract_all(text, '[A-Z]')) AS upper, len(regexp_extract_all(text, '[.,;:!?()''"-]')) AS punct, len(regexp_extract_all(text, '[^\x00-\x7F]')) AS wide FROM d LEFT JOIN rep USING (doc_id)),
good AS (SELECT doc_id FROM b WHERE n_words >= 20 AND 100 * n_repeat_words <= 30 * n_words AND 100 * n_symbols <= {quality.MAX_SYMBOL_PERCENT} * n_chars),
cl AS MATERIALIZED (SELECT doc_id, lang, unnest(range(7)) AS k, unnest([n_chars - word_chars, digit, upper, punct, n_symbols, wide, word_chars - digit - upper - punct - n_symbols - wide]) AS n FROM b),
wd AS (SELECT doc_id, list_position({_LIST}, lower(rtrim(x, '.,'))) AS k, count(*) AS n FROM (SELECT doc_id, unnest(w) AS x FROM d) GROUP BY ALL),
co AS MATERIALIZED (SELECT d.doc_id, d.lang, t.k, COALESCE(wd.n, 0) AS n FROM d CROSS JOIN (SELECT unnest(range(1, {len(quality.WORDS) + 1})) AS k) t LEFT JOIN wd ON wd.doc_id = d.doc_id AND wd.k = t.k),
sy AS MATERIALIZED (SELECT doc_id, lang, k, sum(n) AS n FROM (SELECT doc_id, lang, CASE WHEN k = 4 THEN 0 ELSE 1 END AS k, n FROM cl) GROUP BY ALL),
js_ AS (SELECT doc_id, min(js) AS js FROM {_distance("sy", "y")} GROUP BY doc_id),
jc AS (SELECT doc_id, min(js) AS js FROM {_distance("cl", "y")} GROUP BY doc_id),
jw AS (SELECT doc_id, min(js) AS js FROM {_distance("co", "y")} GROUP BY doc_id),
li AS MATERIALIZED (SELECT b.lang, 100 * sum(x.n) >= {quality.MIN_COMMON_PERCENT} * sum(n_words) AS listed FROM b JOIN good USING (doc_id) JOIN (SELECT doc_id, sum(n) AS n FROM co GROUP BY doc_id) x USING (doc_id) WHERE b.lang IS NOT NULL GROUP BY b.lang),
j AS (SELECT b.*, COALESCE(li.listed, (SELECT bool_and(listed) FROM li), false) AS decides, jc.js AS cd, js_.js AS sd, jw.js AS wdist, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM b LEFT JOIN jc USING (doc_id) LEFT JOIN js_ USING (doc_id) LEFT JOIN jw USING (doc_id) LEFT JOIN li ON li.lang = b.lang)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed,
 NOT base_failed AND NOT (n_chars >= {quality.GUARD_CHARS} AND (COALESCE(cd, 0.0) > {quality.MAX_CHAR_DISTANCE} OR COALESCE(sd, 0.0) > {quality.MAX_SYMBOL_DISTANCE})) AND NOT (decides AND n_words >= {quality.GUARD_WORDS} AND COALESCE(wdist, 1.0) > {quality.MAX_WORD_DISTANCE}) AS kept,
 round(cd, 6) AS char_distance, round(sd, 6) AS symbol_distance, round(wdist, 6) AS word_distance FROM j"""


def _rule(host: str, path: str, what: int) -> str:
    rules = sorted(urls.RULES, key=lambda r: (-len(r[1] + r[2]), r[0] != "allow"))
    return "CASE " + " ".join(f"WHEN ({host} = '{h}' OR ends_with({host}, '.{h}')) AND starts_with({path}, '{p}') THEN '{(h + p, a)[what]}'" for a, h, p in rules) + " END"


def _split(url: str) -> tuple[str, str]:
    rest = f"COALESCE(CASE WHEN position('://' IN {url}) > 0 THEN substr({url}, position('://' IN {url}) + 3) ELSE '' END, '')"
    return f"translate(regexp_extract({rest}, '^([^/?#]*)', 1), '{_UP}', '{_LOW}')", f"regexp_extract({rest}, '^[^/?#]*([^?#]*)', 1)"


def _node(url: str) -> str:
    scheme, path = f"lower(regexp_extract({url}, '^([^:/?#]+)://', 1))", f"regexp_extract({url}, '^[^:/?#]+://[^/?#]*([^?#]*)', 1)"
    host = f"lower(regexp_extract({url}, '^[^:/?#]+://([^/?#]*)', 1))"
    host = f"CASE {scheme} WHEN 'http' THEN regexp_replace({host}, ':80$', '') WHEN 'https' THEN regexp_replace({host}, ':443$', '') ELSE regexp_replace({host}, ':$', '') END"
    parts = f"str_split({path}, '/')"
    walked = f"list_reduce(list_prepend('', {parts}[2:]), lambda d, x: CASE x WHEN '..' THEN regexp_replace(d, '/[^/]*$', '') WHEN '.' THEN d ELSE d || '/' || x END)"
    whole = f"({walked} || CASE WHEN {parts}[-1] IN ('.', '..') THEN '/' ELSE '' END)"
    return f"CASE WHEN {scheme} <> '' THEN {scheme} || '://' || {host} || CASE WHEN {whole} = '' THEN '/' ELSE {whole} END || regexp_extract({url}, '^[^?#]*(\\?[^#]*)', 1) END"


_H, _P = _split("url")
_NH, _NP = _split("node")
OP8 = rf"""WITH RECURSIVE own AS MATERIALIZED (SELECT page_id, url, html, {_node("url")} AS node, {_H} AS host, {_P} AS path FROM pages),
named AS (SELECT url, regexp_extract(list_filter(regexp_extract_all(html, '(?i)<link\b[^>]*>'), lambda t: regexp_matches(t, '(?i)\brel\s*=\s*["'']?canonical\b'))[1], '(?i)\bhref\s*=\s*["'']?([^"''\s>]+)', 1) AS t FROM own
 UNION ALL SELECT url, regexp_extract(list_filter(regexp_extract_all(html, '(?i)<meta\b[^>]*>'), lambda t: regexp_matches(t, '(?i)\bhttp-equiv\s*=\s*["'']?refresh\b'))[1], '(?i)\bcontent\s*=\s*["''][^"''>]*?url\s*=\s*[''"]?([^"''\s>]+)', 1) FROM own),
targets AS (SELECT url, CASE WHEN regexp_matches(u, '^[A-Za-z][A-Za-z0-9+.-]*://') THEN u WHEN starts_with(u, '//') THEN regexp_extract(url, '^([^:/?#]+:)', 1) || u WHEN regexp_matches(u, '^[A-Za-z][A-Za-z0-9+.-]*:') THEN NULL
 WHEN starts_with(u, '/') THEN regexp_extract(url, '^([^:/?#]+://[^/?#]*)', 1) || u WHEN starts_with(u, '?') OR starts_with(u, '#') THEN regexp_extract(url, '^([^?#]*)', 1) || u
 ELSE regexp_extract(url, '^([^:/?#]+://[^/?#]*)', 1) || '/' || regexp_extract(url, '^[^:/?#]+://[^/?#]*/([^?#]*/)?', 1) || u END AS target FROM (SELECT url, replace(t, '&amp;', '&') AS u FROM named WHERE t IS NOT NULL AND t <> '' AND contains(url, '://'))),
links AS (SELECT {_node("url")} AS a, {_node("target")} AS b FROM targets),
sides AS MATERIALIZED (SELECT a, b FROM links WHERE a <> b UNION SELECT b, a FROM links WHERE a <> b),
reach(a, node) AS (SELECT a, b FROM sides UNION SELECT reach.a, sides.b FROM reach JOIN sides ON reach.node = sides.a),
heard AS (SELECT a AS node, CASE WHEN bool_or(act = 'allow') THEN 'allow' WHEN bool_or(act = 'block') THEN 'block' ELSE 'allow' END AS v FROM (SELECT a, {_rule(_NH, _NP, 1)} AS act FROM reach) GROUP BY a)
SELECT page_id, host, path, {_rule("host", "path", 0)} AS rule, COALESCE({_rule("host", "path", 1)}, heard.v, 'allow') AS verdict FROM own LEFT JOIN heard ON heard.node = own.node"""
