"""DuckDB SQL for the quality ledger."""

MEASURED = r"""
split AS (
  SELECT doc_id, rid, coalesce(text, '') AS text,
         list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS words,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM numbered),
runs AS (
  SELECT rid, i, array_to_string(words[i:i+4], ' ') AS run
  FROM (SELECT rid, words, unnest(range(1, len(words) - 3)) AS i FROM split WHERE len(words) >= 5)),
again AS (SELECT rid, run FROM runs GROUP BY ALL HAVING count(*) > 1),
covered AS (
  SELECT rid, count(DISTINCT i + k) AS n
  FROM (SELECT r.rid, r.i, unnest(range(0, 5)) AS k FROM runs r JOIN again a ON a.rid = r.rid AND a.run = r.run)
  GROUP BY rid),
m AS (
  SELECT s.rid, s.doc_id, len(words)::BIGINT AS n_words,
         coalesce(list_sum(list_transform(words, lambda w: length(w))), 0)::BIGINT AS word_chars,
         length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols,
         (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
         coalesce(c.n, 0)::BIGINT AS n_repeat_words,
         len(string_split(text, chr(10)))::BIGINT AS n_lines,
         length(regexp_replace(text, '[^\p{Lu}]+', '', 'g'))::BIGINT AS n_capitals,
         length(regexp_replace(text, '[^.?!:;]+', '', 'g'))::BIGINT AS n_stops
  FROM split s LEFT JOIN covered c ON c.rid = s.rid),
judged AS (
  SELECT *, ((n_words < 10)::BIGINT
    + 2 * (100 * n_repeat_words > 20 * n_words)::BIGINT
    + 4 * (10 * n_symbols > 3 * n_words)::BIGINT
    + 8 * (n_lines >= 4 AND 2 * n_dup_lines > n_lines)::BIGINT
    + 16 * (word_chars < 2 * n_words OR word_chars > 20 * n_words)::BIGINT
    + 32 * (2 * n_capitals > word_chars)::BIGINT
    + 64 * (n_words > 400 AND n_stops = 0)::BIGINT)::BIGINT AS failed
  FROM m)
"""
OP10 = (
    "WITH numbered AS (SELECT *, row_number() OVER () AS rid FROM documents),"
    + MEASURED
    + """
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       (failed & 3) <> 0 AS base_failed, (failed & 63) = 0 AS kept, failed
FROM judged
"""
)
