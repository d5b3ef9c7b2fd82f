"""DuckDB SQL that states the results of operators over the given tables."""

CAPTURE_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b FROM pages),
d AS (SELECT page_id, octet_length(b)::BIGINT AS payload_bytes, sha1(b) AS payload_digest FROM p),
g AS (SELECT payload_digest, max(page_id) AS keep, count(*) AS k FROM d WHERE payload_bytes >= 1000 GROUP BY payload_digest)
SELECT d.page_id, d.payload_bytes, d.payload_digest,
       CASE WHEN g.k > 1 AND d.page_id <> g.keep THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN g.k > 1 AND d.page_id <> g.keep THEN g.keep END AS refers_to
FROM d LEFT JOIN g ON g.payload_digest = d.payload_digest AND d.payload_bytes >= 1000
"""

EXACT_DEDUP_SQL = """
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
g AS (SELECT text, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY text),
n AS (SELECT t.doc_id, t.text, row_number() OVER (PARTITION BY t.doc_id, t.text) AS k FROM t)
SELECT n.doc_id, g.keep_id, g.group_size,
       (n.doc_id IS NOT DISTINCT FROM g.keep_id) AND n.k = 1 AS kept, sha256(n.text) AS text_sha256
FROM n JOIN g USING (text)
"""

MIXING_SQL = r"""
WITH d AS (
  SELECT doc_id, source, coalesce('s' || source, 'n') AS skey,
         coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5(coalesce(doc_id::VARCHAR, '-')) AS ticket
  FROM documents),
per AS (SELECT source, skey, sum(size)::BIGINT AS source_size FROM d GROUP BY source, skey),
named AS (
  SELECT *, ((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3)::INT AS cls FROM per),
fill AS (
  SELECT *, CASE cls WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight,
         source_size::DOUBLE * 2 AS cap
  FROM named),
step AS (
  SELECT *, (sum(source_size) OVER ())::DOUBLE * 1.5
            - coalesce(sum(cap) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS remains,
         sum(weight) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest
  FROM fill WINDOW o AS (ORDER BY cap / weight, source NULLS LAST)),
lvl AS (
  SELECT remains / rest AS lv FROM step WHERE cap > remains / rest * weight
  ORDER BY cap / weight, source NULLS LAST LIMIT 1),
goal AS (
  SELECT skey, source_size, cls, CASE WHEN lv IS NULL THEN cap ELSE least(cap, lv * weight) END AS target
  FROM step LEFT JOIN lvl ON true),
placed AS (
  SELECT d.*, g.source_size, g.cls, g.target,
         coalesce(sum(size) OVER (PARTITION BY d.skey ORDER BY ticket, doc_id, size
                                  ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS "at"
  FROM d JOIN goal g USING (skey)),
got AS (
  SELECT *, (greatest(0, least(size, floor(target)::BIGINT - "at"))
             + greatest(0, least(size, floor(target)::BIGINT - "at" - source_size)))::BIGINT AS taken,
         CASE cls WHEN 0 THEN 1.5::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 0.5::DOUBLE END AS a,
         CASE cls WHEN 0 THEN 0.5::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 1.5::DOUBLE END AS b
  FROM placed),
spot AS (
  SELECT *, ("at" / target) * (a + b) / 2.0::DOUBLE AS area, (("at" + source_size) / target) * (a + b) / 2.0::DOUBLE AS area2
  FROM got)
SELECT doc_id, source, size, source_size, target, cls, "at", taken,
       CASE WHEN taken > 0 THEN round(2.0::DOUBLE * area / (a + sqrt(a * a + 2.0::DOUBLE * (b - a) * area)), 9) END AS position,
       CASE WHEN least(size, floor(target)::BIGINT - "at" - source_size) > 0
            THEN round(2.0::DOUBLE * area2 / (a + sqrt(a * a + 2.0::DOUBLE * (b - a) * area2)), 9) END AS position_again
FROM spot
"""

QUALITY_SQL = r"""
WITH t AS (SELECT row_number() OVER () AS r, doc_id, lang, source, coalesce(text, '') AS text FROM documents),
w AS (SELECT r, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS ws FROM t),
win AS (
  SELECT r, i, ws[i] AS a, ws[i + 1] AS b, ws[i + 2] AS c
  FROM (SELECT r, ws, unnest(range(1, len(ws) - 1)) AS i FROM w WHERE len(ws) > 2)),
often AS (SELECT r, i, count(*) OVER (PARTITION BY r, a, b, c) AS k FROM win),
rep AS (
  SELECT r, count(DISTINCT i + j) AS n_repeat_words
  FROM (SELECT r, i, unnest([0, 1, 2]) AS j FROM often WHERE k > 1) GROUP BY r),
line AS (
  SELECT r, count(*) AS n_lines, count(*) - count(DISTINCT l) AS n_dup_lines
  FROM (SELECT r, unnest(string_split(text, chr(10))) AS l FROM t)
  WHERE regexp_matches(l, '[^\x20\x09-\x0D]') GROUP BY r),
m AS (
  SELECT t.r, doc_id, lang, source, len(ws)::BIGINT AS n_words,
         length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
         (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
         coalesce(n_dup_lines, 0)::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words,
         coalesce(n_lines, 0)::BIGINT AS n_lines
  FROM t JOIN w USING (r) LEFT JOIN rep USING (r) LEFT JOIN line USING (r)),
v AS (
  SELECT *, CASE WHEN word_chars > 0 THEN n_symbols * 10000 // word_chars ELSE 0 END AS symbols,
         CASE WHEN n_lines > 0 THEN n_dup_lines * 10000 // n_lines ELSE 0 END AS dup_lines,
         CASE WHEN n_words > 0 THEN n_repeat_words * 10000 // n_words ELSE 0 END AS repeats,
         CASE WHEN n_words > 0 THEN word_chars * 100 // n_words ELSE 0 END AS word_length
  FROM m),
long AS (
  SELECT lang, source, p.m AS measure, p.v AS v
  FROM (SELECT lang, source, unnest([{'m': 'symbols', 'v': symbols}, {'m': 'dup_lines', 'v': dup_lines},
                                     {'m': 'repeats', 'v': repeats}, {'m': 'word_length', 'v': word_length},
                                     {'m': 'word_chars', 'v': word_chars}, {'m': 'n_lines', 'v': n_lines},
                                     {'m': 'n_words', 'v': n_words}]) AS p
        FROM v WHERE n_words > 0)),
sk AS (
  SELECT lang, source, measure,
         CASE WHEN v < 32 THEN v ELSE (length(bin(v)) - 6) * 32 + (v >> (length(bin(v)) - 6)::BIGINT) END AS bucket, count(*) AS n
  FROM long GROUP BY ALL),
lv AS (
  SELECT 'o' AS level, lang, source, measure, bucket, n FROM sk
  UNION ALL SELECT 'l', lang, NULL, measure, bucket, sum(n) FROM sk GROUP BY lang, measure, bucket
  UNION ALL SELECT 'e', NULL, NULL, measure, bucket, sum(n) FROM sk GROUP BY measure, bucket),
cum AS (
  SELECT *, sum(n) OVER (PARTITION BY level, lang, source, measure ORDER BY bucket) AS upto,
         sum(n) OVER (PARTITION BY level, lang, source, measure) AS total FROM lv),
qb AS (
  SELECT level, lang, source, measure, max(total)::BIGINT AS nrows, min(bucket) FILTER (WHERE upto * 10 >= total) AS b1,
         min(bucket) FILTER (WHERE upto * 10 >= total * 5) AS b5, min(bucket) FILTER (WHERE upto * 10 >= total * 9) AS b9
  FROM cum GROUP BY ALL),
q AS (
  SELECT level, lang, source, measure, nrows,
         CASE WHEN b1 < 64 THEN b1 ELSE (b1 - (b1 // 32 - 1) * 32) * (2 ** (b1 // 32 - 1))::BIGINT END AS q1,
         CASE WHEN b5 < 64 THEN b5 ELSE (b5 - (b5 // 32 - 1) * 32) * (2 ** (b5 // 32 - 1))::BIGINT END AS q5,
         CASE WHEN b9 < 64 THEN b9 ELSE (b9 - (b9 // 32 - 1) * 32) * (2 ** (b9 // 32 - 1))::BIGINT END AS q9
  FROM qb),
f AS (
  SELECT r.level, r.lang, r.source, r.measure, r.nrows,
         r.q5 + 5 * greatest(r.q9 - r.q5, r.unit // greatest(1, s.q5)) AS up,
         greatest(0, r.q5 - 5 * greatest(r.q5 - r.q1, r.unit // greatest(1, s.q5))) AS low
  FROM (SELECT *, CASE WHEN measure = 'word_length' THEN 500 ELSE 50000 END AS unit,
               CASE measure WHEN 'symbols' THEN 'word_chars' WHEN 'dup_lines' THEN 'n_lines' ELSE 'n_words' END AS den
        FROM q WHERE measure IN ('symbols', 'dup_lines', 'repeats', 'word_length')) r
       JOIN q s ON s.level = r.level AND s.lang IS NOT DISTINCT FROM r.lang AND s.source IS NOT DISTINCT FROM r.source AND s.measure = r.den),
fl AS (
  SELECT l.lang, l.measure, least((l.nrows * l.up + 200 * e.up) // (l.nrows + 200), 2 * e.up) AS up,
         greatest((l.nrows * l.low + 200 * e.low) // (l.nrows + 200), e.low // 2) AS low
  FROM f l JOIN f e ON l.level = 'l' AND e.level = 'e' AND e.measure = l.measure),
th AS (
  SELECT o.lang, o.source, o.measure, least((o.nrows * o.up + 200 * l.up) // (o.nrows + 200), 2 * l.up) AS up,
         greatest((o.nrows * o.low + 200 * l.low) // (o.nrows + 200), l.low // 2) AS low
  FROM f o JOIN fl l ON o.level = 'o' AND l.measure = o.measure AND l.lang IS NOT DISTINCT FROM o.lang),
lim AS (
  SELECT lang, source, max(up) FILTER (WHERE measure = 'symbols') AS fs, max(up) FILTER (WHERE measure = 'dup_lines') AS fd,
         max(up) FILTER (WHERE measure = 'repeats') AS fr, max(up) FILTER (WHERE measure = 'word_length') AS fw,
         max(low) FILTER (WHERE measure = 'word_length') AS fl
  FROM th GROUP BY lang, source),
j AS (
  SELECT v.*, fs, fd, fr, fw, fl, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed
  FROM v LEFT JOIN lim ON lim.lang IS NOT DISTINCT FROM v.lang AND lim.source IS NOT DISTINCT FROM v.source)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND NOT (coalesce(symbols > fs, false) OR coalesce(dup_lines > fd, false)
                                OR coalesce(repeats > fr, false) OR coalesce(word_length > fw, false)
                                OR coalesce(word_length < fl, false)) AS kept
FROM j
"""
