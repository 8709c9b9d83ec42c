"""DuckDB SQL that gives the same rows as the queries of the same names."""

ORACLES: dict[str, str] = {}

ORACLES["op9_quality_cascade"] = r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w
  FROM documents
), grams AS (
  SELECT r, i, array_to_string(w[i : i + 7], ' ') AS g
  FROM (SELECT r, w, unnest(range(1, len(w) - 6)) AS i FROM d WHERE len(w) >= 8)
), repeated AS (
  SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM grams) WHERE n > 1
), hit AS (
  SELECT r, count(DISTINCT i + k) AS n_repeat_words
  FROM repeated, (SELECT unnest(range(0, 8)) AS k) GROUP BY r
), lines AS (
  SELECT r, count(*) AS n_lines, count(*) - count(DISTINCT l) AS n_dup_lines
  FROM (SELECT r, unnest(string_split(text, chr(10))) AS l FROM d)
  WHERE regexp_matches(l, '[^\x20\x09-\x0D]') GROUP BY r
), m AS (
  SELECT d.doc_id, len(w) AS n_words,
         CAST(length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
         CAST(length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(length(regexp_replace(text, '[^!]+', '', 'g')) AS BIGINT) AS n_shouts,
         coalesce(n_lines, 0) AS n_lines, coalesce(n_dup_lines, 0) AS n_dup_lines,
         coalesce(n_repeat_words, 0) AS n_repeat_words
  FROM d LEFT JOIN hit USING (r) LEFT JOIN lines USING (r)
), b AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT (base_failed OR 10 * n_symbols > n_words OR 2 * n_shouts > n_words
            OR word_chars < 2 * n_words OR word_chars > 14 * n_words OR 2 * n_dup_lines > n_lines) AS kept
FROM b
"""

ORACLES["op3_source_mix"] = r"""
WITH s AS (
  SELECT doc_id, CASE WHEN source IS NULL THEN '1' ELSE '0' || source END AS sk,
         len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size,
         md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS place
  FROM documents
), per AS (
  SELECT sk, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY sk) AS pos FROM s GROUP BY sk
), w AS (
  SELECT *, CAST([5, 2, 1][(pos - 1) % 3 + 1] AS DOUBLE) AS weight, 2.0::DOUBLE * source_size AS cap FROM per
), lv AS (
  SELECT *, cap / weight AS ratio,
         (1.5::DOUBLE * sum(source_size) OVER () - coalesce(sum(cap) OVER b, 0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER b, 0)) AS level
  FROM w WINDOW b AS (ORDER BY cap / weight, sk ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), water AS (SELECT arg_min(level, ratio) AS water FROM lv WHERE level <= ratio
), t AS (SELECT *, CASE WHEN water IS NULL THEN cap ELSE least(cap, weight * water) END AS target FROM lv, water
), st AS (
  SELECT *, sum(target) OVER () AS total, sum(target) OVER (ORDER BY sk ROWS UNBOUNDED PRECEDING) AS upto FROM t
), slots AS (
  SELECT i AS slot, ((i % 2147483648) * 1327217885 % 2147483648) / 2147483648.0::DOUBLE AS x
  FROM (SELECT unnest(range(0, (SELECT CAST(ceil(max(total) / 16) AS BIGINT) FROM st))) AS i)
), ranked AS (
  SELECT sk, CAST(ceil(source_size / 16.0) AS BIGINT) AS blocks, row_number() OVER (PARTITION BY sk ORDER BY slot) - 1 AS rank
  FROM slots JOIN st ON x >= (upto - target) / total AND x < upto / total
), taken AS (SELECT sk, rank % blocks AS block, count(*) AS times FROM ranked WHERE rank < 2 * blocks GROUP BY ALL
), placed AS (
  SELECT *, row_number() OVER () AS r, coalesce(sum(size) OVER (PARTITION BY sk ORDER BY place, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM s
), parts AS (
  SELECT *, unnest(range(CAST(start // 16 AS BIGINT), CAST((start + size - 1) // 16 + 1 AS BIGINT))) AS block FROM placed WHERE size > 0
), got AS (
  SELECT r, sum((least(start + size, (block + 1) * 16) - greatest(start, block * 16)) * times) AS taken FROM parts JOIN taken USING (sk, block) GROUP BY r
)
SELECT doc_id, size, source_size, target, CAST(coalesce(taken, 0) AS BIGINT) AS taken
FROM placed LEFT JOIN got USING (r) JOIN st USING (sk)
"""

ORACLES["op6_debruijn_dedup"] = r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
), grams AS (
  SELECT r, doc_id, i, md5(array_to_string(w[i : i + 12], ' ')) AS g
  FROM (SELECT r, doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM d WHERE len(w) >= 13)
), hit AS (
  SELECT r, i FROM (SELECT r, i, doc_id, min(doc_id) OVER (PARTITION BY g) AS low FROM grams) WHERE low < doc_id
), gone AS (
  SELECT DISTINCT r, i + k AS i FROM hit, (SELECT unnest(range(0, 13)) AS k)
), kept AS (
  SELECT words.r, array_to_string(list(w ORDER BY words.i) FILTER (gone.i IS NULL), ' ') AS t, count(gone.i) AS n
  FROM (SELECT r, unnest(range(1, len(w) + 1)) AS i, unnest(w) AS w FROM d) AS words LEFT JOIN gone ON words.r = gone.r AND words.i = gone.i
  GROUP BY words.r
)
SELECT doc_id, len(w) AS n_words, coalesce(n, 0) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN kept USING (r)
"""
