"""DuckDB SQL over the given tables, one text per query that SQL can express."""

OP9 = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         md5('7:' || CAST(doc_id AS VARCHAR)) AS h FROM documents),
laid AS (SELECT *, CAST(sum(size) OVER (PARTITION BY source ORDER BY h, doc_id ROWS UNBOUNDED PRECEDING) AS BIGINT) - size AS start FROM sized),
src AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
wts AS (SELECT *, [5, 2, 1][1 + CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 AS INT)] AS weight FROM src),
grid AS (SELECT sum(source_size) AS tokens FROM src),
-- sources stop one after another as the level rises; the level is tried at each stop
lev AS (SELECT w.source, w.source_size, w.weight,
          (SELECT sum(least(2 * v.source_size * w.weight, 2 * w.source_size * v.weight)) * 100 <= any_value(g.tokens) * 150 * w.weight FROM wts v, grid g) AS stopped
        FROM wts w),
rest AS (SELECT sum(CASE WHEN stopped THEN 2 * source_size ELSE 0 END) AS cap, sum(CASE WHEN stopped THEN 0 ELSE weight END) AS weight FROM lev),
tgt AS (SELECT l.source, source_size,
          CASE WHEN stopped THEN CAST(2 * source_size AS DOUBLE)
               ELSE CAST(l.weight AS DOUBLE) * CAST(150 * tokens - 100 * rest.cap AS DOUBLE) / CAST(100 * rest.weight AS DOUBLE) END AS target
        FROM lev l, rest, grid),
goal AS (SELECT *, CASE WHEN target > 0 THEN greatest(1, CAST(round(target) AS BIGINT)) ELSE 0 END AS words FROM tgt)
SELECT doc_id, l.source, size, u.source_size, target,
       CAST(CASE WHEN size = 0 THEN 0 ELSE (words // u.source_size) * size + greatest(0, least(size, words % u.source_size - start)) END AS BIGINT) AS taken
FROM laid l JOIN goal u ON l.source IS NOT DISTINCT FROM u.source
"""

OP10 = r"""
WITH d AS (SELECT doc_id, lang, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT doc_id, i, array_to_string(w[i:i + 4], ' ') AS k FROM d, unnest(generate_series(1, len(w) - 4)) u(i) WHERE len(w) >= 5),
r AS (SELECT doc_id, i FROM g QUALIFY count(*) OVER (PARTITION BY doc_id, k) > 1),
c AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM r, generate_series(0, 4) x(j) GROUP BY doc_id),
l AS (SELECT doc_id, count(*) AS n, count(*) - count(DISTINCT line) AS dup FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM d)
      WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id),
m AS (SELECT d.doc_id, lang, source, CAST(len(w) AS BIGINT) AS n_words, CAST(len(array_to_string(w, '')) AS BIGINT) AS word_chars,
        CAST(len(regexp_extract_all(t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols, CAST(coalesce(l.dup, 0) AS BIGINT) AS n_dup_lines,
        CAST(coalesce(c.n, 0) AS BIGINT) AS n_repeat_words, CAST(coalesce(l.n, 0) AS BIGINT) AS n_lines,
        CAST(len(regexp_extract_all(t, '[!-/:-@\[-`{-~]')) AS BIGINT) AS n_marks
      FROM d LEFT JOIN c USING (doc_id) LEFT JOIN l USING (doc_id)),
v AS (SELECT *, CASE WHEN word_chars > 0 THEN (1000 * n_marks) // word_chars ELSE 0 END AS mark_pm,
        CASE WHEN n_lines > 0 THEN (1000 * n_dup_lines) // n_lines ELSE 0 END AS dup_line_pm,
        CASE WHEN n_words > 0 THEN (100 * word_chars) // n_words ELSE 0 END AS word_len_pc,
        (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed FROM m),
long AS (SELECT lang, source, unnest(['mark_pm', 'dup_line_pm', 'word_len_pc']) AS rule, unnest([mark_pm, dup_line_pm, word_len_pc]) AS x FROM v WHERE NOT base_failed),
bin AS (SELECT *, CASE WHEN x < 128 THEN x ELSE (x >> CAST(floor(log2(x)) - 6 AS INT)) << CAST(floor(log2(x)) - 6 AS INT) END AS b FROM long),
lev AS (SELECT 0 AS level, lang, source, rule, b FROM bin UNION ALL SELECT 1, lang, NULL, rule, b FROM bin UNION ALL SELECT 2, NULL, NULL, rule, b FROM bin),
q AS (SELECT level, lang, source, rule, count(*) AS total, quantile_disc(b, 0.25) AS q1, quantile_disc(b, 0.75) AS q3, quantile_disc(b, 0.995) AS q9 FROM lev GROUP BY ALL),
g2 AS (SELECT *, CASE WHEN q3 > q1 THEN q3 + 4 * (q3 - q1) ELSE q9 END AS fence FROM q),
f AS (SELECT level, lang, source, max(total) AS total, max(fence) FILTER (rule = 'mark_pm') AS f1,
        max(fence) FILTER (rule = 'dup_line_pm') AS f2, max(fence) FILTER (rule = 'word_len_pc') AS f3 FROM g2 GROUP BY level, lang, source),
p AS (SELECT a.lang, a.source,
        CASE WHEN a.total >= 30 THEN a.f1 WHEN b.total >= 30 THEN b.f1 ELSE c.f1 END AS mark_pm_max,
        CASE WHEN a.total >= 30 THEN a.f2 WHEN b.total >= 30 THEN b.f2 ELSE c.f2 END AS dup_line_pm_max,
        CASE WHEN a.total >= 30 THEN a.f3 WHEN b.total >= 30 THEN b.f3 ELSE c.f3 END AS word_len_pc_max
      FROM f a JOIN f b ON b.level = 1 AND a.lang IS NOT DISTINCT FROM b.lang JOIN f c ON c.level = 2 WHERE a.level = 0)
SELECT v.*, p.mark_pm_max, p.dup_line_pm_max, p.word_len_pc_max,
       NOT base_failed AND coalesce(mark_pm <= mark_pm_max, true) AND coalesce(dup_line_pm <= dup_line_pm_max, true) AND coalesce(word_len_pc <= word_len_pc_max, true) AS kept
FROM v LEFT JOIN p ON v.lang IS NOT DISTINCT FROM p.lang AND v.source IS NOT DISTINCT FROM p.source
"""

ORACLES = {"op9_source_mix": OP9, "op10_adaptive_rules": OP10}

#: Pages of the given tables hold their main text in one article of headings and paragraphs.
OP7 = r"""
WITH a AS (SELECT page_id, url, regexp_extract(coalesce(html, ''), '<article>(.*)</article>', 1, 's') AS t FROM pages),
b AS (SELECT page_id, url, string_split(regexp_replace(t, '</?(p|h1)>', chr(1), 'g'), chr(1)) AS parts FROM a),
c AS (SELECT page_id, url, list_transform(parts, lambda x: regexp_replace(regexp_replace(x, '<br>', ' ', 'g'), '<[^>]*>', '', 'g')) AS parts FROM b),
d AS (SELECT page_id, url, list_transform(parts, lambda x: trim(regexp_replace(
        regexp_replace(regexp_replace(regexp_replace(regexp_replace(x, '&lt;?', '<', 'g'), '&gt;?', '>', 'g'), '&quot;?', '"', 'g'), '&amp;?', '&', 'g'), '\s+', ' ', 'g'))) AS parts FROM c),
e AS (SELECT page_id, url, array_to_string(list_filter(parts, lambda x: x <> ''), chr(10) || chr(10)) AS text FROM d)
SELECT page_id, url, text, CAST(length(text) AS BIGINT) AS n_chars FROM e
"""
ORACLES["op7_tag_paths"] = OP7

OP5 = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS k FROM d, unnest(generate_series(1, greatest(1, len(w) - 4))) u(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
o AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS x FROM s a JOIN s b ON a.k = b.k AND a.doc_id <> b.doc_id GROUP BY ALL),
e AS (SELECT a, b FROM o JOIN n na ON a = na.doc_id JOIN n nb ON b = nb.doc_id WHERE 100 * x >= 75 * (na.n + nb.n - x)),
r AS (SELECT a AS doc_id, a AS via FROM (SELECT DISTINCT a FROM e) UNION SELECT r.doc_id, e.b FROM r JOIN e ON r.via = e.a),
c AS (SELECT doc_id, min(via) AS component_id FROM r GROUP BY doc_id),
k AS (SELECT a AS doc_id, count(*) AS n_links FROM e GROUP BY a)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, coalesce(c.component_id, d.doc_id) AS component_id, CAST(coalesce(k.n_links, 0) AS BIGINT) AS n_links
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN c USING (doc_id) LEFT JOIN k USING (doc_id)
"""
ORACLES["op5_jaccard_join"] = OP5
