"""SQL that gives the rows of the operators' queries, for those that SQL can express on whole tables.

SimHash (XXH64), toxicity (a trained model), token counts (an automaton over a vocabulary file), quality (XXH64 buckets),
line dedup (edit distance in code points) and the pipeline have none; tests/llm hold them against plain versions.
"""

from . import urls

_LOWER = "translate({0}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = r"regexp_extract_all(coalesce({0}, ''), '[^\x20\x09-\x0D]+')"
_ITEM_WORDS = "regexp_extract_all(" + _LOWER.format("coalesce({0}, '')") + r", '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

_DECONTAMINATE = rf"""
WITH item AS (SELECT DISTINCT CAST(item_id AS VARCHAR) AS item, {_ITEM_WORDS.format("text")} AS w FROM benchmark WHERE item_id IS NOT NULL),
win AS (SELECT DISTINCT item, least(len(w), 13) AS n, array_to_string(list_slice(w, i, i + least(len(w), 13) - 1), ' ') AS win
        FROM (SELECT item, w, unnest(range(1, greatest(1, len(w) - 12) + 1)) AS i FROM item WHERE len(w) > 0) q),
doc AS (SELECT row_number() OVER () AS r, doc_id, {_ITEM_WORDS.format("text")} AS w FROM documents),
seen AS (SELECT r, n, i, array_to_string(list_slice(w, i, i + n - 1), ' ') AS win
       FROM (SELECT r, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM doc, (SELECT DISTINCT n FROM win) l WHERE len(w) >= n) q),
hit AS (SELECT seen.r, seen.i, seen.n, win.item FROM seen JOIN win ON seen.n = win.n AND seen.win = win.win),
covered AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS p FROM hit) q GROUP BY r),
found AS (SELECT r, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT r, item FROM hit) q GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
 coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM doc LEFT JOIN covered USING (r) LEFT JOIN found USING (r)"""


def _level(name: str, groups: str) -> str:
    """CTEs with the posterior means of a level: groups has g, n, bad, mean0."""
    return f"""{name}_g AS ({groups}),
{name}_f AS (SELECT sum(n * pow(CAST(bad AS DOUBLE) / n - mean0, 2)) AS b, sum(mean0 * (1 - mean0)) AS w, sum(n * mean0 * (1 - mean0)) AS s FROM {name}_g),
{name}_s AS (SELECT 1 / greatest(0.001, least(0.5, (b - w) / greatest(s - w, 1e-9))) - 1 AS strength FROM {name}_f),
{name} AS (SELECT g, n, bad, strength, (bad + strength * mean0) / (n + strength) AS mean FROM {name}_g, {name}_s)"""


_SHOWN = r"regexp_replace(regexp_replace(coalesce(html, ''), '<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->', ' ', 'gis'), '<[^>]*>', ' ', 'gs')"
for _name, _char in urls.NAMED:
    _SHOWN = f"replace({_SHOWN}, '{_name}', '{_char.replace(chr(39), chr(39) * 2)}')"
_BUCKET = f"CAST('0x' || substr(md5(right(w, {urls.ENDING})), 1, 4) AS INTEGER) % {urls.BUCKETS}"
_URLS = rf"""
WITH known AS (SELECT CAST(doc_id AS BIGINT) AS doc_id, min(quality) AS quality FROM labels WHERE doc_id IS NOT NULL AND quality IS NOT NULL GROUP BY 1), taken AS (SELECT * FROM known ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id LIMIT 20000),
taught AS (SELECT quality, {_BUCKET} AS b FROM (SELECT quality, unnest({_WORDS.format("text")}) AS w FROM documents JOIN taken USING (doc_id)) q),
tally AS (SELECT b, count(*) FILTER (WHERE quality = 0) AS bad, count(*) FILTER (WHERE quality <> 0) AS good FROM taught GROUP BY 1), sums AS (SELECT coalesce(sum(bad), 0) AS n_bad, coalesce(sum(good), 0) AS n_good FROM tally),
weight AS (SELECT b, CASE WHEN n_bad > 0 AND n_good > 0 THEN ln((coalesce(bad, 0) + 1) / CAST(n_bad + {urls.BUCKETS} AS DOUBLE)) - ln((coalesce(good, 0) + 1) / CAST(n_good + {urls.BUCKETS} AS DOUBLE)) ELSE 0 END AS x FROM (SELECT unnest(range({urls.BUCKETS})) AS b) every LEFT JOIN tally USING (b), sums),
page AS (SELECT row_number() OVER () AS r, page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest, html FROM pages),
shown AS (SELECT r, {_BUCKET} AS b FROM (SELECT r, unnest({_WORDS.format(_SHOWN)}) AS w FROM page) q), scored AS (SELECT r, sum(x) > 0 AS bad FROM shown JOIN weight USING (b) GROUP BY r),
own AS (SELECT r, page_id, {_LOWER.format("regexp_extract(rest, '^[^/?#]*')")} AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path, CASE WHEN bad THEN 1 ELSE 0 END AS bad FROM page LEFT JOIN scored USING (r)),
named AS (SELECT host, count(*) AS n, sum(bad) AS bad, regexp_replace(regexp_extract(host, '([^@]*)$', 1), ':[0-9]*$', '') AS name FROM own GROUP BY host),
cut AS (SELECT *, str_split(name, '.') AS l, regexp_matches(name, '^[0-9]+(\.[0-9]+){{3}}$') OR starts_with(name, '[') AS numeric FROM named),
sized AS (SELECT *, CASE WHEN len(l) > 2 AND l[-2] || '.' || l[-1] IN {urls.SUFFIXES} THEN 3 WHEN len(l) > 1 THEN 2 ELSE 1 END AS k FROM cut),
hosts AS (SELECT host, n, bad, CASE WHEN numeric OR k = 1 THEN name WHEN k = 3 THEN l[-3] || '.' || l[-2] || '.' || l[-1] ELSE l[-2] || '.' || l[-1] END AS domain, CASE WHEN numeric THEN '[0-9]' WHEN k = 3 THEN l[-2] || '.' || l[-1] ELSE l[-1] END AS suffix FROM sized),
domains AS (SELECT domain, suffix, sum(n) AS n, sum(bad) AS bad FROM hosts GROUP BY 1, 2), suffixes AS (SELECT suffix, sum(n) AS n, sum(bad) AS bad FROM domains GROUP BY 1), root AS (SELECT (sum(bad) + 0.5) / (sum(n) + 1.0) AS mean0 FROM hosts),
{_level("ls", "SELECT suffix AS g, n, bad, (SELECT mean0 FROM root) AS mean0 FROM suffixes")},
{_level("ld", "SELECT domain AS g, d.n, d.bad, ls.mean AS mean0 FROM domains d JOIN ls ON d.suffix = ls.g")},
{_level("lh", "SELECT host AS g, h.n, h.bad, ld.mean AS mean0 FROM hosts h JOIN ld ON h.domain = ld.g")},
judged AS (SELECT g, greatest(0.0, mean - 1.645 * sqrt(mean * (1 - mean) / (n + strength + 1))) > (SELECT mean0 FROM root) AS blocked FROM lh),
rules(verdict, rh, rp) AS (VALUES ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'), ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')),
fit AS (SELECT r, arg_max(rh || rp, length(rh || rp)) AS rule, arg_max(verdict, length(rh || rp)) AS verdict FROM own, rules WHERE (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp) GROUP BY r)
SELECT own.page_id, host, path, rule, coalesce(fit.verdict, CASE WHEN blocked THEN 'block' ELSE 'allow' END) AS verdict FROM own JOIN judged ON host = g LEFT JOIN fit ON own.r = fit.r"""

_MIX = rf"""
WITH d AS (SELECT doc_id, source, CAST(len({_WORDS.format("text")}) AS BIGINT) AS size FROM documents),
a AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS src FROM d GROUP BY source),
b AS (SELECT *, CAST(sum(source_size) OVER () AS BIGINT) AS total, CAST([5, 2, 1][(src - 1) % 3 + 1] AS BIGINT) AS weight, 3 * source_size AS most FROM a),
c AS (SELECT *, coalesce(sum(most) OVER (ORDER BY CAST(most AS DOUBLE) / weight, src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS most_before,
      sum(weight) OVER (ORDER BY CAST(most AS DOUBLE) / weight, src ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS weight_left FROM b),
e AS (SELECT *, (total - most_before) * weight >= most * weight_left AS is_full FROM c),
f AS (SELECT *, total - coalesce(sum(most) FILTER (WHERE is_full) OVER (), 0) AS rest, coalesce(sum(weight) FILTER (WHERE NOT is_full) OVER (), 0) AS open_weight FROM e),
g AS (SELECT src, source, source_size, total, CASE WHEN is_full THEN CAST(most AS DOUBLE) ELSE CAST(weight * rest AS DOUBLE) / CAST(open_weight AS DOUBLE) END AS target FROM f),
h AS (SELECT *, CASE WHEN total > 0 THEN CAST(floor(target / total * 4294967296.0) AS BIGINT) ELSE 0 END AS width FROM g),
share AS (SELECT *, CAST(sum(width) OVER (ORDER BY src) AS BIGINT) AS hi, CAST(sum(width) OVER (ORDER BY src) - width AS BIGINT) AS lo, greatest(1, (total + 1048575) // 1048576) AS block FROM h),
slot AS (SELECT k, (k * 2654435769) % 4294967296 AS point FROM (SELECT unnest(range(CAST(0 AS BIGINT), (SELECT (max(total) + max(block) - 1) // max(block) FROM share))) AS k) q),
drawn AS (SELECT src, row_number() OVER (PARTITION BY src ORDER BY k) - 1 AS nth, (source_size + block - 1) // block AS n_blocks FROM slot JOIN share ON point >= lo AND point < hi),
times AS (SELECT src, nth % n_blocks AS block_no, count(*) AS times FROM drawn WHERE nth < 3 * n_blocks GROUP BY 1, 2),
placed AS (SELECT row_number() OVER () AS r, doc_id, size, source_size, target, src, block, coalesce(sum(size) OVER (PARTITION BY src ORDER BY md5(coalesce(CAST(doc_id AS VARCHAR), '')), doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS o
           FROM d JOIN share ON d.source IS NOT DISTINCT FROM share.source),
piece AS (SELECT *, unnest(range(CAST(o // block AS BIGINT), CAST((o + size - 1) // block + 1 AS BIGINT))) AS block_no FROM placed WHERE size > 0),
got AS (SELECT r, sum(times * (least(o + size, (p.block_no + 1) * block) - greatest(o, p.block_no * block))) AS taken FROM piece p JOIN times t ON p.src = t.src AND p.block_no = t.block_no GROUP BY r)
SELECT doc_id, size, source_size, target, CAST(coalesce(taken, 0) AS BIGINT) AS taken FROM placed LEFT JOIN got USING (r)"""

_SUBSTRING = rf"""
WITH doc AS (SELECT row_number() OVER () AS r, doc_id, {_WORDS.format("text")} AS w FROM documents),
win AS (SELECT r, i, array_to_string(list_slice(w, i, i + 34), ' ') AS win FROM (SELECT r, w, unnest(range(1, len(w) - 33)) AS i FROM doc WHERE len(w) >= 35) q),
hit AS (SELECT r, i FROM win WHERE win IN (SELECT win FROM win GROUP BY win HAVING count(*) > 1)),
gone AS (SELECT DISTINCT r, unnest(range(i, i + 35)) AS i FROM hit),
word AS (SELECT r, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS i FROM doc),
kept AS (SELECT r, string_agg(word, ' ' ORDER BY i) AS kept, count(*) AS n FROM word ANTI JOIN gone USING (r, i) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM doc LEFT JOIN kept USING (r)"""

_LM = rf"""
WITH doc AS (SELECT row_number() OVER () AS r, doc_id, {_WORDS.format("text")} AS w FROM documents),
pos AS (SELECT r, i, w[i] AS c, CASE WHEN i > 1 THEN w[i - 1] END AS b, CASE WHEN i > 2 THEN w[i - 2] END AS a FROM (SELECT r, w, unnest(range(1, len(w) + 1)) AS i FROM doc) q),
own AS (SELECT r, c AS x, CAST(NULL AS VARCHAR) AS y, CAST(NULL AS VARCHAR) AS z, count(*) AS n FROM pos GROUP BY 1, 2 UNION ALL
        SELECT r, b, c, NULL, count(*) FROM pos WHERE b IS NOT NULL GROUP BY 1, 2, 3 UNION ALL SELECT r, a, b, c, count(*) FROM pos WHERE a IS NOT NULL GROUP BY 1, 2, 3, 4),
rest AS (SELECT r, x, y, z, sum(n) OVER (PARTITION BY x, y, z) - n AS n FROM own),
e1 AS (SELECT r, x, n FROM rest WHERE y IS NULL), e2 AS (SELECT r, x, y, n FROM rest WHERE y IS NOT NULL AND z IS NULL), e3 AS (SELECT r, x, y, z, n FROM rest WHERE z IS NOT NULL),
size AS (SELECT r, greatest(1, (SELECT sum(len(w)) FROM doc) - len(w)) AS rest FROM doc),
met AS (SELECT pos.r, a, b, rest, u.n AS u, d.n AS d, t.n AS t, du.n AS du, td.n AS td FROM pos JOIN size USING (r) JOIN e1 u ON u.r = pos.r AND u.x = c LEFT JOIN e2 d ON d.r = pos.r AND d.x = b AND d.y = c
 LEFT JOIN e3 t ON t.r = pos.r AND t.x = a AND t.y = b AND t.z = c LEFT JOIN e1 du ON du.r = pos.r AND du.x = b LEFT JOIN e2 td ON td.r = pos.r AND td.x = a AND td.y = b),
s1 AS (SELECT *, ln((CASE WHEN u > 0 THEN u ELSE 0.4 END) / CAST(rest AS DOUBLE)) AS l1 FROM met),
s2 AS (SELECT *, CASE WHEN b IS NULL THEN l1 WHEN d > 0 THEN ln(CAST(d AS DOUBLE) / greatest(du, 1)) ELSE ln(0.4) + l1 END AS l2 FROM s1),
s3 AS (SELECT r, CASE WHEN a IS NULL THEN l2 WHEN t > 0 THEN ln(CAST(t AS DOUBLE) / greatest(td, 1)) ELSE ln(0.4) + l2 END AS l, CASE WHEN a IS NOT NULL THEN t <= 0 WHEN b IS NOT NULL THEN d <= 0 ELSE false END AS lost FROM s2),
t AS (SELECT r, count(*) FILTER (WHERE lost) AS n_backoff, sum(l) AS log_score FROM s3 GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_backoff, 0) AS n_backoff, round(coalesce(log_score, 0), 4) AS log_score, round(log_score / len(w), 6) AS mean_log_score FROM doc LEFT JOIN t USING (r)"""

SQL: dict[str, str] = {"op3_decontaminate": _DECONTAMINATE, "op4_url_reputation": _URLS, "op5_mix_sources": _MIX, "op7_substring_dedup": _SUBSTRING, "op8_lm_score": _LM}
