"""DuckDB SQL for the operators that SQL can express, written apart from the Spark form."""

from __future__ import annotations

W = r"[^\x20\x09-\x0D]+"

OP9 = r"""
WITH plain AS (
  SELECT *, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         coalesce(CASE WHEN length(text) > 0 THEN length(translate(text, '#*$%&|<>', '')) / length(text) END, 1.0)::DOUBLE AS c FROM documents),
base AS (
  SELECT doc_id, source, size, greatest(0.05::DOUBLE, c * c * c * c * least(1.0::DOUBLE, size / 100.0::DOUBLE)) AS w,
         (('0x' || substr(md5('42:' || coalesce(doc_id::VARCHAR, '')), 1, 12))::BIGINT::DOUBLE + 0.5) / 281474976710656.0 AS u
  FROM plain),
keyed AS (SELECT doc_id, source, size, -ln(u) / w AS key FROM base),
per AS (SELECT source, sum(size)::BIGINT AS source_size FROM keyed GROUP BY source),
named AS (SELECT *, 1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 AS weight, 3 * source_size AS cap FROM per),
lev AS (
  SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
            / (sum(weight) OVER () - coalesce(sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE AS level
  FROM named),
tgt AS (SELECT source, source_size, least(cap::DOUBLE, (max(level) OVER ()) * weight) AS target FROM lev),
aim AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS epochs FROM tgt),
run AS (
  SELECT k.doc_id, k.size, a.source_size, a.target, a.epochs, round(a.target - a.epochs * a.source_size)::BIGINT AS budget,
         coalesce(sum(k.size) OVER (PARTITION BY k.source ORDER BY k.key, k.doc_id, k.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start
  FROM keyed k JOIN aim a ON k.source IS NOT DISTINCT FROM a.source)
SELECT doc_id, size, source_size, target, (epochs * size + CASE WHEN 2 * (budget - start) > size THEN size ELSE 0 END)::BIGINT AS taken FROM run
"""

OP2 = r"""
WITH parts AS (
  SELECT page_id, url, html, translate(coalesce(CASE WHEN strpos(url, '://') > 0 THEN regexp_extract(substr(url, strpos(url, '://') + 3), '^[^/?#]*', 0) END, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         coalesce(CASE WHEN strpos(url, '://') > 0 THEN regexp_extract(substr(url, strpos(url, '://') + 3), '^[^/?#]*([^?#]*)', 1) END, '') AS path
  FROM pages),
seen AS (
  SELECT *, regexp_replace(coalesce(html, ''), '(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<nav\b.*?</nav\s*>|<footer\b.*?</footer\s*>|<!--.*?-->|<[^>]*>', ' ', 'g') AS vis FROM parts),
lab AS (
  SELECT host, (regexp_matches(host, 'cheap-|free-bets|spam|ads-|casino|pills|porn|viagra') OR len(regexp_extract_all(vis, '[^\x20\x09-\x0D]+')) < 20
               OR length(vis) - length(translate(vis, '#*$%|', '')) > 0.1 * length(vis))::BIGINT AS bad FROM seen),
cnt AS (
  SELECT host, count(*) AS n, sum(bad)::BIGINT AS k, string_split(host, '.') AS p FROM lab GROUP BY host),
hosts AS (
  SELECT host, n, k, CASE WHEN two IN ('ac.uk', 'co.jp', 'co.nz', 'co.uk', 'com.au', 'com.br', 'com.cn', 'gov.uk', 'net.au', 'org.au', 'org.uk') THEN array_to_string(p[-3:], '.') ELSE two END AS domain,
         CASE WHEN two IN ('ac.uk', 'co.jp', 'co.nz', 'co.uk', 'com.au', 'com.br', 'com.cn', 'gov.uk', 'net.au', 'org.au', 'org.uk') THEN two ELSE p[-1] END AS suffix
  FROM (SELECT *, array_to_string(p[-2:], '.') AS two FROM cnt)),
doms AS (SELECT domain, suffix, sum(n) AS n, sum(k) AS k FROM hosts GROUP BY ALL),
sufs AS (SELECT suffix, sum(n) AS n, sum(k) AS k FROM doms GROUP BY ALL),
root AS (SELECT (sum(k) + 1) / (sum(n) + 2) AS q FROM sufs),
fs AS (SELECT sum(q * (1 - q)) AS a, sum((k - n * q) * (k - n * q) / n) AS b, sum((n - 1) * q * (1 - q)) AS c FROM sufs, root),
ws AS (SELECT coalesce(least(greatest(round(CASE WHEN (b - a) / nullif(c, 0) > 0 THEN c / (b - a) - 1 ELSE 200.0 END, 6), 2.0), 200.0), 200.0) AS w FROM fs),
ms AS (SELECT suffix, (k + w * q) / (n + w) AS q FROM sufs, root, ws),
fd AS (SELECT sum(q * (1 - q)) AS a, sum((k - n * q) * (k - n * q) / n) AS b, sum((n - 1) * q * (1 - q)) AS c FROM doms JOIN ms USING (suffix)),
wd AS (SELECT coalesce(least(greatest(round(CASE WHEN (b - a) / nullif(c, 0) > 0 THEN c / (b - a) - 1 ELSE 200.0 END, 6), 2.0), 200.0), 200.0) AS w FROM fd),
md AS (SELECT domain, (k + w * q) / (n + w) AS q FROM doms JOIN ms USING (suffix), wd),
fh AS (SELECT sum(q * (1 - q)) AS a, sum((k - n * q) * (k - n * q) / n) AS b, sum((n - 1) * q * (1 - q)) AS c FROM hosts JOIN md USING (domain)),
wh AS (SELECT coalesce(least(greatest(round(CASE WHEN (b - a) / nullif(c, 0) > 0 THEN c / (b - a) - 1 ELSE 200.0 END, 6), 2.0), 200.0), 200.0) AS w FROM fh),
mh AS (SELECT host, (k + w * q) / (n + w) AS m, n + w AS t FROM hosts JOIN md USING (domain), wh),
rep AS (SELECT host, round(m - 1.64 * sqrt(m * (1 - m) / (t + 1)), 6) > 0.5 AS blocked FROM mh),
rules(rule, says) AS (VALUES ('com/en/', 'block'), ('example.com/en/7', 'allow'), ('net/de/', 'allow'), ('example.net/de/8', 'block'), ('org/es/', 'block')),
fit AS (
  SELECT p.page_id, arg_max(rule, length(rule)) AS rule, arg_max(says, length(rule)) AS says
  FROM parts p JOIN rules ON (p.host = split_part(rule, '/', 1) OR ends_with(p.host, '.' || split_part(rule, '/', 1))) AND starts_with(p.path, substr(rule, strpos(rule, '/')))
  GROUP BY p.page_id)
SELECT p.page_id, p.host, p.path, f.rule, coalesce(f.says, CASE WHEN r.blocked THEN 'block' ELSE 'allow' END) AS verdict
FROM parts p LEFT JOIN rep r USING (host) LEFT JOIN fit f USING (page_id)
"""

OP8 = r"""
WITH base AS (
  SELECT row_number() OVER () AS r, doc_id, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
win AS (
  SELECT r, unnest(range(1, len(ws) - 1)) AS i, ws FROM base WHERE len(ws) >= 3),
wkey AS (SELECT r, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS g FROM win),
rep AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS c FROM wkey) WHERE c > 1),
cov AS (SELECT r, count(DISTINCT p) AS n FROM (SELECT r, unnest([i, i + 1, i + 2]) AS p FROM rep) GROUP BY r),
lines AS (SELECT r, l FROM (SELECT r, unnest(string_split(t, chr(10))) AS l FROM base) WHERE regexp_matches(l, '[^\x20\x09-\x0D]')),
dup AS (SELECT r, count(*) - count(DISTINCT l) AS n FROM lines GROUP BY r),
m AS (
  SELECT b.doc_id, b.source, len(ws)::BIGINT AS n_words, list_sum(list_transform(ws, lambda x: length(x)))::BIGINT AS wc,
         (length(t) - length(translate(t, '#*$%&|<>', '')))::BIGINT AS n_symbols, coalesce(d.n, 0)::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words
  FROM base b LEFT JOIN cov c USING (r) LEFT JOIN dup d USING (r)),
j AS (
  SELECT *, coalesce(wc, 0)::BIGINT AS word_chars, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
         n_words > 0 AND (n_symbols > 0.1 * n_words OR n_dup_lines * 10 > 0.3 * n_words OR NOT coalesce(wc, 0) / greatest(n_words, 1) BETWEEN 2.0 AND 12.0) AS failed FROM m),
h AS (SELECT source, count(*) AS n, sum((failed OR base_failed)::BIGINT) AS f FROM j GROUP BY source),
g AS (SELECT (sum(f) + 1) / (sum(n) + 2) AS p FROM h),
e AS (SELECT p, sum(p * (1 - p)) AS a, sum((f - n * p) * (f - n * p) / n) AS b, sum((n - 1) * p * (1 - p)) AS c FROM h, g GROUP BY p),
w AS (SELECT p, round(greatest(2.0, least(500.0, coalesce(CASE WHEN (b - a) / nullif(c, 0) > 0 THEN c / (b - a) - 1 END, 500.0))), 6) AS w FROM e),
q AS (SELECT *, (f + w * p) / (n + w) AS q FROM h, w),
v AS (SELECT source, round(q - d, 6) > 0.5 AS blocked, round(q + d, 6) <= least(0.25, round(p, 6)) AS trusted FROM (SELECT *, 2.0 * sqrt(q * (1 - q) / (n + w + 1)) AS d FROM q))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND NOT coalesce(blocked, false) AND (NOT failed OR coalesce(trusted, false)) AS kept
FROM j LEFT JOIN v ON j.source IS NOT DISTINCT FROM v.source
"""

SQL = {"op2_url_filter": OP2, "op8_host_rules": OP8, "op9_mixing": OP9}


def _op6() -> str:
    """Phrases by consecutive words, and the share of each template's words in every block of its length and a quarter."""
    from levelset.llm.licenses import TEMPLATES

    rows = ", ".join(f"({k}, '{label}', '{text.lower().replace(chr(39), chr(39) * 2)}')" for k, (label, text) in enumerate(TEMPLATES))
    return rf"""
WITH base AS (
  SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents),
pos AS (SELECT r, unnest(ws) AS w, unnest(range(len(ws))) AS i FROM base WHERE len(ws) > 0),
seq AS (SELECT r, i, w, lead(w) OVER p AS w1, lead(w, 2) OVER p AS w2 FROM pos WINDOW p AS (PARTITION BY r ORDER BY i)),
hit AS (
  SELECT r, i, 'cc-by' AS label FROM seq WHERE w = 'cc' AND w1 = 'by'
  UNION ALL SELECT r, i, 'gpl' FROM seq WHERE w = 'general' AND w1 = 'public' AND w2 = 'license'
  UNION ALL SELECT r, i, 'reserved' FROM seq WHERE w = 'all' AND w1 = 'rights' AND w2 = 'reserved'),
h AS (SELECT r, count(*) AS n_base, min(i) AS first_word, max(i) AS last_word, string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM hit GROUP BY r),
t(k, label, txt) AS (VALUES {rows}),
tw AS (SELECT DISTINCT k, label, unnest(regexp_extract_all(txt, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')) AS w FROM t),
tn AS (SELECT k, label, count(*) AS n FROM tw GROUP BY ALL),
tl AS (SELECT k, len(regexp_extract_all(txt, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')) AS m FROM t),
len_ AS (SELECT k, m + greatest(m // 4, 8) AS reach FROM tl),
occ AS (SELECT r, k, w, i FROM pos JOIN tw USING (w)),
enough AS (SELECT r, k FROM occ JOIN tn USING (k) GROUP BY r, k, n HAVING count(DISTINCT w) >= ceil(0.9 * n - 1e-9)),
met AS (
  SELECT x.r, tn.label, count(DISTINCT y.w) / any_value(tn.n) AS share
  FROM occ x JOIN enough ON enough.r = x.r AND enough.k = x.k JOIN len_ ON len_.k = x.k JOIN occ y ON y.r = x.r AND y.k = x.k AND y.i >= x.i AND y.i < x.i + len_.reach JOIN tn ON tn.k = x.k
  GROUP BY x.r, x.k, x.i, tn.label HAVING count(DISTINCT y.w) >= ceil(0.9 * any_value(tn.n) - 1e-9)),
m AS (SELECT r, max(share) AS best FROM met GROUP BY r),
l AS (SELECT r, string_agg(DISTINCT label, ',' ORDER BY label) AS labels FROM (SELECT r, label FROM met UNION SELECT r, label FROM hit) GROUP BY r)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word,
       coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, CASE WHEN n_base > 0 THEN 1.0 ELSE coalesce(best, 0.0) END::DOUBLE AS score
FROM base LEFT JOIN h USING (r) LEFT JOIN m USING (r) LEFT JOIN l USING (r)
"""


SQL["op6_license_scan"] = _op6()


OP4 = r"""
WITH base AS (
  SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
p AS (SELECT r, unnest(ws) AS w, unnest(range(len(ws))) AS i FROM base WHERE len(ws) > 0),
s AS (SELECT r, i, w, lag(w) OVER o AS v, lag(w, 2) OVER o AS u FROM p WINDOW o AS (PARTITION BY r ORDER BY i)),
d1 AS (SELECT r, w, count(*) AS c FROM s GROUP BY ALL), c1 AS (SELECT w, sum(c) AS c FROM d1 GROUP BY ALL),
d2 AS (SELECT r, v, w, count(*) AS c FROM s WHERE i >= 1 GROUP BY ALL), c2 AS (SELECT v, w, sum(c) AS c FROM d2 GROUP BY ALL),
d3 AS (SELECT r, u, v, w, count(*) AS c FROM s WHERE i >= 2 GROUP BY ALL), c3 AS (SELECT u, v, w, sum(c) AS c FROM d3 GROUP BY ALL),
o1 AS (SELECT r, w, c1.c - d1.c AS c FROM d1 JOIN c1 USING (w)),
o2 AS (SELECT r, v, w, c2.c - d2.c AS c FROM d2 JOIN c2 USING (v, w)),
o3 AS (SELECT r, u, v, w, c3.c - d3.c AS c FROM d3 JOIN c3 USING (u, v, w)),
x AS (
  SELECT s.r, s.i, t.c AS n3, b.c AS n2, cb.c AS k3, uu.c AS n1, cu.c AS k2
  FROM s JOIN o1 uu ON uu.r = s.r AND uu.w = s.w LEFT JOIN o1 cu ON cu.r = s.r AND cu.w = s.v
  LEFT JOIN o2 b ON b.r = s.r AND b.v = s.v AND b.w = s.w LEFT JOIN o2 cb ON cb.r = s.r AND cb.v = s.u AND cb.w = s.v
  LEFT JOIN o3 t ON t.r = s.r AND t.u = s.u AND t.v = s.v AND t.w = s.w),
y AS (
  SELECT r, CASE WHEN i >= 2 AND n3 > 0 THEN ln(n3) - ln(greatest(k3, 1)) WHEN i >= 1 AND n2 > 0 THEN ln(n2) - ln(greatest(k2, 1)) + ln(0.4) * (least(i, 2) - 1) END AS a,
         ln(greatest(n1, 1)) + ln(0.4) * least(i, 2) AS b FROM x),
z AS (SELECT r, sum(coalesce(a, b)) AS logs, count(*) FILTER (WHERE a IS NULL) AS singles FROM y GROUP BY r),
t AS (SELECT sum(len(ws)) AS n FROM base)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(singles, 0)::BIGINT AS n_backoff,
       CASE WHEN len(ws) > 0 THEN round((logs - singles * ln(greatest(t.n - len(ws), 1))) / len(ws), 6) END AS score
FROM base LEFT JOIN z USING (r), t
"""
SQL["op4_lm_score"] = OP4
