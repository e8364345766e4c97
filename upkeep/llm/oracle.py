"""DuckDB SQL for the results of those text queries that SQL can express. It shares no step with the operators: groups are
listed, every pair that shares a shingle is compared, thresholds are found by sorting."""

from __future__ import annotations

BLANK = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]"

HOST_QUALITY = rf"""WITH d AS (SELECT doc_id, source, coalesce(text, '') AS t FROM documents),
w AS (SELECT *, regexp_extract_all(t, '{WORD}+') AS words, list_filter(string_split(t, chr(10)), lambda l: regexp_matches(l, '{WORD}')) AS lines FROM d),
g AS (SELECT doc_id, i, array_to_string(words[i:i + 7], ' ') AS g FROM w, unnest(range(1, len(words) - 6)) r(i)),
r AS (SELECT doc_id, g FROM g GROUP BY ALL HAVING count(*) > 1),
c AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + 8)) AS p FROM g JOIN r USING (doc_id, g)) GROUP BY doc_id),
m AS (SELECT w.doc_id, source, len(words)::BIGINT AS n_words, length(regexp_replace(t, '{BLANK}+', '', 'g'))::BIGINT AS word_chars,
    length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
    coalesce(c.n, 0)::BIGINT AS n_repeat_words, len(lines) AS n_lines FROM w LEFT JOIN c ON w.doc_id = c.doc_id),
f AS (SELECT *, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
    (100 * n_symbols > 10 * n_words OR 100 * n_dup_lines > 30 * n_lines OR word_chars < 3 * n_words OR word_chars > 12 * n_words) AS minor_failed,
    (100 * n_symbols > 40 * n_words OR 100 * n_dup_lines > 120 * n_lines) AS wide FROM m),
h AS (SELECT source, count(*) AS n, count(*) FILTER (base_failed OR minor_failed) AS bad FROM f GROUP BY source),
p AS (SELECT sum(bad) / sum(n) AS mean, var_pop(bad / n) AS v FROM h),
q AS (SELECT mean, least(1000.0, greatest(1.0, coalesce(mean * (1 - mean) / nullif(v, 0) - 1, 1000.0))) AS strength FROM p),
s AS (SELECT source, (bad + mean * strength) / (n + strength) AS rate FROM h, q)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, minor_failed, round(rate, 6) AS host_rate, rate >= 0.5 AS host_strict,
    NOT base_failed AND NOT (minor_failed AND (rate >= 0.5 OR wide)) AS kept FROM f JOIN s ON f.source IS NOT DISTINCT FROM s.source"""

SOURCE_MIX = rf"""WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{WORD}+'))::BIGINT AS size,
    ('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 15))::BIGINT AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5.0, 2.0, 1.0][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3]::DOUBLE AS w, (3 * source_size)::DOUBLE AS cap FROM s),
l AS (SELECT *, ((SELECT sum(source_size) FROM s)::DOUBLE - coalesce(sum(cap) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0))
    / sum(w) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w WINDOW o AS (ORDER BY cap / w, source NULLS LAST)),
t AS (SELECT source, source_size, least(cap, w * (SELECT arg_min(level, cap / w) FROM l WHERE level * w <= cap)) AS target FROM l),
r AS (SELECT *, coalesce(floor(target / nullif(source_size, 0)), 0)::BIGINT AS whole, target - coalesce(floor(target / nullif(source_size, 0)), 0) * source_size AS rest FROM t),
x AS (SELECT d.*, r.source_size, r.target, r.whole, r.rest, sum(size) OVER (PARTITION BY d.source ORDER BY h) AS upto FROM d JOIN r ON d.source IS NOT DISTINCT FROM r.source),
y AS (SELECT *, lag(upto, 1, 0) OVER (PARTITION BY source ORDER BY h) AS below FROM x),
e AS (SELECT source, coalesce(min(h) FILTER (upto >= rest), max(h)) AS edge FROM y GROUP BY source)
SELECT doc_id, size, source_size, target, (size * least(3, whole + CASE WHEN h < edge OR h = edge AND upto - rest < rest - below THEN 1 ELSE 0 END))::BIGINT AS taken
FROM y JOIN e ON y.source IS NOT DISTINCT FROM e.source"""

LINE_DEDUP = rf"""WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
a AS (SELECT doc_id, i - 1 AS line, regexp_extract_all(ls[i], '{WORD}+') AS w FROM d, unnest(range(1, len(ls) + 1)) r(i)),
b AS (SELECT doc_id, line, w, array_to_string(w, ' ') AS k, row_number() OVER (PARTITION BY w ORDER BY doc_id, line) AS seen FROM a WHERE len(w) >= 1),
f AS (SELECT doc_id, line, k, w FROM b WHERE seen = 1 AND len(w) >= 8),
v AS (SELECT doc_id, line, i, array_to_string(w[1:i - 1] || w[i + 1:], ' ') AS v FROM f, unnest(range(1, len(w) + 1)) r(i)),
near AS (SELECT x.doc_id, x.line FROM v x JOIN v y ON x.v = y.v AND x.i = y.i AND (y.doc_id, y.line) < (x.doc_id, x.line)
    UNION SELECT x.doc_id, x.line FROM v x JOIN f y ON x.v = y.k AND (y.doc_id, y.line) < (x.doc_id, x.line)
    UNION SELECT x.doc_id, x.line FROM f x JOIN v y ON x.k = y.v AND (y.doc_id, y.line) < (x.doc_id, x.line)),
gone AS (SELECT doc_id, line, false AS near FROM b WHERE seen > 1 UNION ALL SELECT doc_id, line, true FROM near),
n AS (SELECT doc_id, count(*) FILTER (len(w) > 0) AS n_lines FROM a GROUP BY doc_id)
SELECT n.doc_id, n_lines::BIGINT AS n_lines, count(*) FILTER (NOT near)::BIGINT AS n_equal, count(*) FILTER (near)::BIGINT AS n_near,
    coalesce(string_agg(line::VARCHAR, ',' ORDER BY line), '') AS gone FROM n LEFT JOIN gone USING (doc_id) GROUP BY ALL"""

_REACH = """reach(a, b) AS (SELECT {id}, {id} FROM {rows} UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a),
low AS (SELECT a, min(b) AS b FROM reach GROUP BY a)"""

PIVOT_NEAR_DEDUP = f"""WITH RECURSIVE v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
links AS (SELECT x.vec_id AS a, y.vec_id AS b FROM v x JOIN v y ON x.vec_id <> y.vec_id WHERE list_cosine_similarity(x.e, y.e) >= 0.95),
{_REACH.format(id="vec_id", rows="v")},
n AS (SELECT a, count(*) AS n FROM links GROUP BY a)
SELECT vec_id, coalesce(n, 0)::BIGINT AS n_links, low.b AS component_id, vec_id = low.b AS kept FROM v JOIN low ON vec_id = low.a LEFT JOIN n ON vec_id = n.a"""

SETSKETCH_NEAR_DEDUP = rf"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{WORD}+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 3], ' ') AS s FROM w, unnest(range(1, greatest(len(w) - 3, 1) + 1)) r(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM c JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * c >= 80 * (p.n + q.n - c)),
{_REACH.format(id="doc_id", rows="w")}
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, low.b AS component_id, w.doc_id = low.b AS kept FROM w JOIN low ON w.doc_id = low.a LEFT JOIN n ON w.doc_id = n.doc_id"""
