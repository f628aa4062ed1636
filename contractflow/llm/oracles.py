"""DuckDB SQL that checks operators over whole tables: plain windows, sets and sums, with no hash and no candidate search."""

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"
OP8_SQL = rf"""WITH docs AS (SELECT doc_id, {_WORDS} AS words FROM documents),
words AS (SELECT doc_id, unnest(words) AS word, generate_subscripts(words, 1) AS pos FROM docs),
windows AS (SELECT doc_id, pos, list(word) OVER w AS gram FROM words WINDOW w AS (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND 34 FOLLOWING)),
full_windows AS (SELECT doc_id, pos, array_to_string(gram, ' ') AS gram FROM windows WHERE len(gram) = 35),
twice AS (SELECT gram FROM full_windows GROUP BY gram HAVING count(*) > 1),
marks AS (SELECT w.doc_id, w.pos, (t.gram IS NOT NULL)::INT AS hit FROM full_windows w LEFT JOIN twice t USING (gram)),
covered AS (SELECT words.doc_id, words.pos, word, max(coalesce(hit, 0)) OVER (PARTITION BY words.doc_id ORDER BY words.pos ROWS BETWEEN 34 PRECEDING AND CURRENT ROW) AS gone FROM words LEFT JOIN marks USING (doc_id, pos)),
kept AS (SELECT doc_id, count(*) AS n, sum(gone)::BIGINT AS removed, coalesce(string_agg(word, ' ' ORDER BY pos) FILTER (WHERE gone = 0), '') AS rest FROM covered GROUP BY doc_id)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_words, coalesce(removed, 0)::BIGINT AS n_removed, sha256(coalesce(rest, '')) AS kept_sha256 FROM docs LEFT JOIN kept USING (doc_id)"""

OP7_SQL = r"""WITH docs AS (SELECT doc_id, encode(coalesce(text, '')) AS bytes FROM documents),
blocks AS (SELECT doc_id, b, bytes[b + 1 : b + 1099] AS part, octet_length(bytes) AS n FROM (SELECT doc_id, bytes, unnest(range(0, greatest(octet_length(bytes) - 99, 0), 1000)) AS b FROM docs)),
windows AS (SELECT doc_id, b + i AS pos, hex(part[i + 1 : i + 100]) AS s FROM (SELECT doc_id, b, part, unnest(range(0, least(1000, n - 99 - b))) AS i FROM blocks)),
ranked AS (SELECT doc_id, pos, row_number() OVER (PARTITION BY s ORDER BY doc_id, pos) AS place FROM windows),
gone AS (SELECT doc_id, pos, pos + 100 AS stop FROM ranked WHERE place > 1),
starts AS (SELECT doc_id, pos, stop, (pos > coalesce(lag(stop) OVER (PARTITION BY doc_id ORDER BY pos), -1))::INT AS new FROM gone),
runs AS (SELECT doc_id, run, min(pos) AS low, max(stop) AS high FROM (SELECT *, sum(new) OVER (PARTITION BY doc_id ORDER BY pos) AS run FROM starts) GROUP BY doc_id, run),
pieces AS (SELECT doc_id, 0 AS low, min(low) AS high FROM runs GROUP BY doc_id
  UNION ALL SELECT doc_id, high, lead(low, 1, 1000000000) OVER (PARTITION BY doc_id ORDER BY low) FROM runs),
rest AS (SELECT p.doc_id, string_agg(hex(bytes[p.low + 1 : p.high]), '' ORDER BY p.low) AS kept FROM pieces p JOIN docs USING (doc_id) GROUP BY p.doc_id),
sums AS (SELECT doc_id, sum(high - low)::BIGINT AS removed, count(*)::BIGINT AS n FROM runs GROUP BY doc_id)
SELECT doc_id, octet_length(bytes)::BIGINT AS n_bytes, coalesce(removed, 0)::BIGINT AS n_removed, coalesce(n, 0)::BIGINT AS n_spans, sha256(coalesce(unhex(kept), bytes)) AS kept_sha256
FROM docs LEFT JOIN rest USING (doc_id) LEFT JOIN sums USING (doc_id)"""

OP1_SQL = rf"""WITH RECURSIVE docs AS (SELECT doc_id, {_WORDS} AS words FROM documents),
words AS (SELECT doc_id, unnest(words) AS word, generate_subscripts(words, 1) AS pos, len(words) AS n FROM docs),
grams AS (SELECT doc_id, pos, n, list(word) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND 4 FOLLOWING) AS gram FROM words),
shingles AS (SELECT DISTINCT doc_id, array_to_string(gram, ' ') AS gram FROM grams WHERE len(gram) = 5 OR (n < 5 AND pos = 1)),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
shared AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS n FROM shingles a JOIN shingles b USING (gram) WHERE a.doc_id <> b.doc_id GROUP BY ALL),
links AS (SELECT x, y FROM shared s JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE 5 * s.n >= 4 * (p.n + q.n - s.n)),
reach AS (SELECT x, y FROM links UNION SELECT r.x, l.y FROM reach r JOIN links l ON r.y = l.x),
heads AS (SELECT x AS doc_id, min(y) AS least FROM reach GROUP BY x),
degree AS (SELECT x AS doc_id, count(*) AS n FROM links GROUP BY x)
SELECT doc_id, least(doc_id, coalesce(least, doc_id)) AS class_id, coalesce(degree.n, 0)::BIGINT AS n_links, coalesce(sizes.n, 0)::BIGINT AS n_shingles
FROM docs LEFT JOIN heads USING (doc_id) LEFT JOIN degree USING (doc_id) LEFT JOIN sizes USING (doc_id)"""

OP3_SQL = r"""WITH docs AS (SELECT doc_id, lang, coalesce(text, '') AS t FROM documents),
words AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS pos FROM (SELECT doc_id, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w FROM docs)),
grams AS (SELECT doc_id, pos, list(word) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND 2 FOLLOWING) AS gram FROM words),
repeats AS (SELECT doc_id, pos, (len(gram) = 3 AND count(*) OVER (PARTITION BY doc_id, gram) > 1)::INT AS hit FROM grams),
covered AS (SELECT doc_id, max(hit) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS hit FROM repeats),
counts AS (SELECT doc_id, count(*) AS n_words, sum(hit) AS n_repeat_words FROM covered GROUP BY doc_id),
lines AS (SELECT doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM docs),
base AS (SELECT doc_id, lang, t, coalesce(n_words, 0)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
  length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words
  FROM docs JOIN lines USING (doc_id) LEFT JOIN counts USING (doc_id)),
tokens AS (SELECT doc_id, lang, unnest(regexp_extract_all(lower(t), '[^\x20\x09-\x0D!-/:-@\[-`{-~]+')) AS token FROM docs),
common AS (SELECT lang, token, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, token) AS k FROM tokens WHERE length(token) <= 5 GROUP BY lang, token QUALIFY k <= 24),
bins AS (SELECT doc_id, 'word' AS kind, k, x FROM (SELECT doc_id, coalesce(c.k, 25) AS k, count(*)::DOUBLE AS x FROM tokens LEFT JOIN common c ON c.lang IS NOT DISTINCT FROM tokens.lang AND c.token = tokens.token GROUP BY ALL)
  UNION ALL SELECT doc_id, 'char', k, x::DOUBLE FROM (SELECT doc_id, unnest(range(7)) AS k, unnest([low, up, dig, gap, mark, sym, n - low - up - dig - gap - mark - sym]) AS x FROM (SELECT doc_id, length(t) AS n,
    n - length(regexp_replace(t, '[a-z ]', '', 'g')) AS low, n - length(regexp_replace(t, '[A-Z]', '', 'g')) AS up, n - length(regexp_replace(t, '[0-9]', '', 'g')) AS dig, n - length(regexp_replace(t, '[\x09-\x0D]', '', 'g')) AS gap,
    n - length(regexp_replace(t, '[.,;:!?''"()-]', '', 'g')) AS mark, n - length(regexp_replace(t, '[#*$%&|<>+=/\\@^_`~{}\[\]]', '', 'g')) AS sym FROM docs)) WHERE x > 0),
totals AS (SELECT doc_id, kind, sum(x) AS n FROM bins GROUP BY ALL),
refs AS (SELECT lang, kind, k, sum(x) AS y FROM bins JOIN docs USING (doc_id) GROUP BY ALL),
ref_totals AS (SELECT lang, kind, sum(y) AS m, sum(y) FILTER (WHERE k < 25) AS hits FROM refs GROUP BY ALL),
terms AS (SELECT s.doc_id, s.kind, s.n, r.y / z.m AS q, coalesce(b.x, 0) / s.n AS p FROM totals s JOIN docs d USING (doc_id) JOIN refs r ON r.lang IS NOT DISTINCT FROM d.lang AND r.kind = s.kind
  JOIN ref_totals z ON z.lang IS NOT DISTINCT FROM d.lang AND z.kind = s.kind LEFT JOIN bins b ON b.doc_id = s.doc_id AND b.kind = s.kind AND b.k = r.k WHERE z.hits > 0 OR s.kind = 'char'),
distances AS (SELECT doc_id, kind, any_value(n) AS n, sqrt(greatest(sum((CASE WHEN p > 0 THEN p * log2(2 * p / (p + q)) ELSE 0 END + q * log2(2 * q / (p + q))) / 2), 0)) AS d FROM terms GROUP BY ALL),
judged AS (SELECT b.*, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, coalesce(c.d, 0) AS cd, coalesce(c.n >= 200, false) AS cn, coalesce(w.d, 0) AS wd, coalesce(w.n >= 100, false) AS wn
  FROM base b LEFT JOIN distances c ON c.doc_id = b.doc_id AND c.kind = 'char' LEFT JOIN distances w ON w.doc_id = b.doc_id AND w.kind = 'word'),
steps AS (SELECT lang, kind, step, sum(n) OVER (PARTITION BY lang, kind ORDER BY step) AS below, sum(n) OVER (PARTITION BY lang, kind) AS total FROM (
  SELECT lang, kind, floor(d * 1000) AS step, count(*) AS n FROM (SELECT lang, 'char' AS kind, cd AS d FROM judged WHERE NOT base_failed AND cn UNION ALL SELECT lang, 'word', wd FROM judged WHERE NOT base_failed AND wn) GROUP BY ALL)),
quartiles AS (SELECT lang, kind, min(step) FILTER (WHERE 4 * below >= total) AS low, min(step) FILTER (WHERE 4 * below >= 3 * total) AS high FROM steps WHERE total >= 20 GROUP BY ALL),
cuts AS (SELECT lang, kind, greatest((high + 2.5::DOUBLE * (high - low)) / 1000, CASE kind WHEN 'char' THEN 0.29 ELSE 0.35 END) AS cut FROM quartiles)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, round(cd, 6) AS char_distance, round(wd, 6) AS word_distance,
  NOT base_failed AND NOT (cn AND coalesce(cd > x.cut, false)) AND NOT (wn AND coalesce(wd > y.cut, false)) AS kept
FROM judged j LEFT JOIN cuts x ON x.lang IS NOT DISTINCT FROM j.lang AND x.kind = 'char' LEFT JOIN cuts y ON y.lang IS NOT DISTINCT FROM j.lang AND y.kind = 'word'"""
