"""DuckDB twins of the queries that SQL can express."""

WORDS = r"regexp_extract_all(coalesce({0}, ''), '[^\x20\x09-\x0D]+')"
ALNUM = r"regexp_extract_all(translate(coalesce({0}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

MIX_TARGETS = f"""
WITH d AS (SELECT doc_id, source, len({WORDS.format('text')})::BIGINT AS size FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [3.0::DOUBLE, 1.0::DOUBLE, 2.0::DOUBLE][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS w,
             2.0::DOUBLE * source_size AS cap, (sum(source_size) OVER ())::DOUBLE * 150 / 100 AS budget FROM s),
o AS (SELECT *, coalesce(sum(cap) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS capped,
             sum(w) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS free FROM w),
f AS (SELECT *, row_number() OVER (ORDER BY cap / w, source NULLS LAST) AS k FROM o),
l AS (SELECT k, capped, free FROM f WHERE (budget - capped) / free * w <= cap ORDER BY k LIMIT 1)
SELECT f.source, f.source_size, CASE WHEN l.k IS NULL OR f.k < l.k THEN f.cap ELSE least((f.budget - l.capped) * f.w / l.free, f.cap) END AS target
FROM f LEFT JOIN l ON true
"""

MIXED = "(({0}) % 2147483647 + 2147483647) % 2147483647"
KEY = MIXED.format("((coalesce(doc_id, 0) % 2147483647 + 2147483647) % 2147483647) * 48271 + 20240229")
OP9 = f"""
WITH t AS ({MIX_TARGETS}),
d AS (SELECT doc_id, source, len({WORDS.format('text')})::BIGINT AS size, {KEY} AS k0 FROM documents),
k1 AS (SELECT *, {MIXED.format('xor(k0, k0 >> 15) * 16807 + 20240229')} AS k1 FROM d),
k2 AS (SELECT *, {MIXED.format('xor(k1, k1 >> 15) * 69621 + 20240229')} AS k FROM k1),
p AS (SELECT doc_id, source, size, coalesce(sum(size) OVER (PARTITION BY source ORDER BY k, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before FROM k2),
w AS (SELECT p.*, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN floor(t.target / t.source_size)::BIGINT ELSE 0 END AS whole
      FROM p JOIN t ON p.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target, whole * size + greatest(0, least(size, floor(target)::BIGINT - whole * source_size - before)) AS taken FROM w
"""

OP2 = f"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i+3], ' ') AS sh FROM (SELECT doc_id, w, unnest(range(1, greatest(1, len(w) - 3) + 1)) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*)::BIGINT AS n FROM s GROUP BY doc_id),
c AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS common FROM s x JOIN s y ON x.sh = y.sh AND x.doc_id < y.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM c JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * common >= 80 * (p.n + q.n - common)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r(doc_id, other) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.doc_id, e.b FROM r JOIN e ON e.a = r.other)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, g.component_id, d.doc_id = g.component_id AS kept
FROM d LEFT JOIN n USING (doc_id) JOIN (SELECT doc_id, min(other) AS component_id FROM r GROUP BY doc_id) g USING (doc_id)
"""

OP6 = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
p AS (SELECT doc_id, unnest(range(0, length(h) // 2 - 49)) AS i, h FROM d WHERE length(h) >= 100),
w AS (SELECT doc_id, i, substr(h, 2 * i + 1, 100) AS s FROM p),
f AS (SELECT s, min(doc_id) AS first FROM w GROUP BY s HAVING count(DISTINCT doc_id) > 1),
m AS (SELECT w.doc_id, i FROM w JOIN f USING (s) WHERE w.doc_id > f.first),
g AS (SELECT doc_id, i, CASE WHEN i <= max(i) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) + 50 THEN 0 ELSE 1 END AS new FROM m),
r AS (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM g),
sp AS (SELECT doc_id, run, min(i) AS a, max(i) + 50 AS b FROM r GROUP BY doc_id, run),
k AS (SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS before FROM sp),
o AS (SELECT k.doc_id, string_agg(substr(h, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) AS kept, max(b) AS last, sum(b - a)::BIGINT AS n_removed, count(*)::BIGINT AS n_spans FROM k JOIN d USING (doc_id) GROUP BY k.doc_id)
SELECT d.doc_id, (length(h) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans,
       sha256(unhex(CASE WHEN last IS NULL THEN h ELSE kept || substr(h, 2 * last + 1) END)) AS kept_sha256
FROM d LEFT JOIN o USING (doc_id)
"""

OP10 = rf"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, source, coalesce(text, '') AS t, {WORDS.format('text')} AS w FROM documents),
p AS (SELECT rid, w, unnest(range(1, len(w) - 6)) AS i FROM d WHERE len(w) >= 8),
g AS (SELECT rid, i, array_to_string(w[i:i+7], ' ') AS win FROM p),
r AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, win) AS n FROM g) WHERE n > 1),
c AS (SELECT rid, count(DISTINCT j) AS n FROM (SELECT rid, unnest(range(i, i + 8)) AS j FROM r) GROUP BY rid),
ln AS (SELECT rid, count(*) - count(DISTINCT l) AS n FROM (SELECT rid, unnest(string_split(t, chr(10))) AS l FROM d) WHERE regexp_matches(l, '[^\x20\x09-\x0D]') GROUP BY rid),
m AS (SELECT d.doc_id, d.source, len(w)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
             len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, coalesce(ln.n, 0)::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words
      FROM d LEFT JOIN c USING (rid) LEFT JOIN ln USING (rid)),
b AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM m),
h AS (SELECT source, count(*)::DOUBLE AS n, count(*) FILTER (base_failed)::DOUBLE AS f FROM b GROUP BY source),
t AS (SELECT sum(n) AS n, sum(f) AS f, count(*) AS k, sum(f * f / n) AS q, sum(n * n) AS n2 FROM h),
v AS (SELECT f / n AS m, ((q - f * f / n) - (k - 1) * (f / n) * (1 - f / n)) / (n - n2 / n - (k - 1) + 1e-9) AS tau2 FROM t),
a AS (SELECT m, CASE WHEN tau2 > 0 AND m > 0 AND m < 1 THEN greatest(m * (1 - m) / tau2 - 1, 1e-3) ELSE 1e9 END AS k FROM v),
hv AS (SELECT h.source, (h.f + a.m * a.k) / (h.n + a.k) <= 0.8 AS ok FROM h, a)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND ok AS kept
FROM b JOIN hv ON b.source IS NOT DISTINCT FROM hv.source
"""

OP8 = f"""
WITH it AS (SELECT item_id, {ALNUM.format('text')} AS w FROM benchmark),
win AS (SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[i:i+9], ' ') AS win
        FROM (SELECT item_id, w, unnest(range(1, greatest(1, len(w) - 9) + 1)) AS i FROM it WHERE len(w) > 0)),
d AS (SELECT row_number() OVER () AS rid, doc_id, {ALNUM.format('text')} AS w FROM documents),
lens AS (SELECT DISTINCT n FROM win),
p AS (SELECT rid, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, lens WHERE len(w) >= n),
hit AS (SELECT p.rid, p.i, p.n, win.item_id FROM p JOIN win ON win.n = p.n AND win.win = array_to_string(p.w[p.i:p.i+p.n-1], ' ')),
words AS (SELECT rid, count(DISTINCT j) AS n FROM (SELECT rid, unnest(range(i, i + n)) AS j FROM hit) GROUP BY rid),
items AS (SELECT rid, count(*) AS n, string_agg(s, ',' ORDER BY s) AS s FROM (SELECT DISTINCT rid, item_id::VARCHAR AS s FROM hit) GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(words.n, 0)::BIGINT AS n_hit, coalesce(items.n, 0)::BIGINT AS n_items,
       sha256(coalesce(items.s, '')) AS items_sha256, coalesce(words.n, 0) > 0 AS contaminated
FROM d LEFT JOIN words USING (rid) LEFT JOIN items USING (rid)
"""

SQL = {"op2_minhash_near_dedup": OP2, "op6_suffix_array_dedup": OP6, "op8_decontamination": OP8, "op9_mixing": OP9, "op10_quality_rules": OP10}
