"""DuckDB SQL for the queries of this package that SQL can express."""

OP3 = r"""
WITH words AS (
  SELECT doc_id, lang, source, coalesce(text, '') AS t,
    list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls
  FROM documents),
windows AS (
  SELECT doc_id, i, array_to_string(ws[i:i+7], ' ') AS w
  FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 6)) AS i FROM words WHERE len(ws) >= 8)),
twice AS (SELECT doc_id, i FROM windows QUALIFY count(*) OVER (PARTITION BY doc_id, w) > 1),
covered AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + 8)) AS p FROM twice) GROUP BY doc_id),
base AS (
  SELECT words.doc_id, lang, source, len(ws)::BIGINT AS n_words, coalesce(length(array_to_string(ws, '')), 0)::BIGINT AS word_chars,
    length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
    len(ls)::BIGINT AS n_lines, coalesce(covered.n, 0)::BIGINT AS n_repeat_words
  FROM words LEFT JOIN covered USING (doc_id)),
measured AS (
  SELECT *, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
    1000 * word_chars // greatest(n_words, 1) AS letters, 1000 * n_symbols // greatest(word_chars, 1) AS symbols,
    1000 * n_dup_lines // greatest(n_lines, 1) AS lines, 1000 * n_repeat_words // greatest(n_words, 1) AS repeats
  FROM base),
stacked AS (UNPIVOT (SELECT lang, source, letters, symbols, lines, repeats FROM measured WHERE NOT base_failed) ON letters, symbols, lines, repeats INTO NAME feature VALUE x),
hist AS (
  SELECT lang, source, feature, b, sum(count(*)) OVER (PARTITION BY lang, source, feature ORDER BY b) AS upto, sum(count(*)) OVER (PARTITION BY lang, source, feature) AS total
  FROM (SELECT *, CASE WHEN x < 64 THEN x ELSE (length(bin(x)) - 6) * 32 + (x >> (length(bin(x)) - 6)::BIGINT) END AS b FROM stacked) GROUP BY lang, source, feature, b),
quart AS (
  SELECT lang, source, feature, min(b) FILTER (upto >= ceil(total * 0.25)) AS b1, min(b) FILTER (upto >= ceil(total * 0.75)) AS b3 FROM hist GROUP BY ALL),
vals AS (
  SELECT lang, source, feature, CASE WHEN b1 < 64 THEN b1 ELSE (b1 - 32 * ((b1 - 32) // 32)) << ((b1 - 32) // 32) END AS q1,
    CASE WHEN b3 < 64 THEN b3 ELSE (b3 - 32 * ((b3 - 32) // 32)) << ((b3 - 32) // 32) END AS q3 FROM quart),
fences AS (
  SELECT lang, source, feature, q1 - 4 * s AS low, q3 + 4 * s AS high
  FROM (SELECT *, greatest(q3 - q1, q3 // 10 + CASE feature WHEN 'letters' THEN 300 WHEN 'symbols' THEN 15 ELSE 60 END) AS s FROM vals)),
wide AS (
  SELECT lang, source, max(high) FILTER (feature = 'letters') AS lh, max(low) FILTER (feature = 'letters') AS ll, max(high) FILTER (feature = 'symbols') AS sh,
    max(high) FILTER (feature = 'lines') AS nh, max(high) FILTER (feature = 'repeats') AS rh FROM fences GROUP BY ALL)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  (NOT base_failed AND coalesce(letters <= lh AND symbols <= sh AND lines <= nh AND repeats <= rh AND letters >= ll, true)) AS kept
FROM measured LEFT JOIN wide ON measured.lang IS NOT DISTINCT FROM wide.lang AND measured.source IS NOT DISTINCT FROM wide.source
"""

OP4 = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2]))::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0)
SELECT query_id, rank::INTEGER AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5
"""

SQL = {"op3_quality_rules": OP3, "op4_voronoi_knn": OP4}
