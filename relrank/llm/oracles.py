"""DuckDB SQL for the queries of this package that SQL can express."""

from __future__ import annotations

#: Measures of one text; used by the query on quality and by the pipeline's first stage.
QUALITY_MEASURES = r"""
w AS (
  SELECT doc_id, source, coalesce(text, '') AS text, list_filter(regexp_split_to_array(coalesce(text, ''), '[ \t\n\x0B\f\r]+'), lambda x: x <> '') AS words,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^ \t\n\x0B\f\r]')) AS lines
  FROM {docs}),
win AS (
  SELECT doc_id, i, md5(array_to_string(words[i:i + 4], chr(10))) AS h FROM w, unnest(range(1, len(words) - 3)) AS t(i)),
twice AS (
  SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, h) AS n FROM win) WHERE n > 1),
rep AS (
  SELECT doc_id, count(DISTINCT i + k) AS n FROM twice, unnest(range(0, 5)) AS t(k) GROUP BY doc_id),
m AS (
  SELECT w.doc_id, source, len(words)::BIGINT AS n_words, length(array_to_string(words, ''))::BIGINT AS word_chars,
         (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
         (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, len(lines)::BIGINT AS n_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words
  FROM w LEFT JOIN rep ON w.doc_id = rep.doc_id),
f AS (
  SELECT *, n_words < 10 AS fails_short, 100 * n_repeat_words > 20 * n_words AS fails_repeats, n_symbols > n_words AS fails_symbols,
         100 * n_dup_lines > 30 * n_lines AS fails_dup_lines, word_chars < 2 * n_words OR word_chars > 15 * n_words AS fails_word_length FROM m),
host AS (
  SELECT source, rule, count(*)::DOUBLE AS n, sum(failed::INT)::DOUBLE AS bad FROM (
    SELECT source, unnest(['short', 'repeats', 'symbols', 'dup_lines', 'word_length']) AS rule,
           unnest([fails_short, fails_repeats, fails_symbols, fails_dup_lines, fails_word_length]) AS failed FROM f)
  GROUP BY source, rule),
prior AS (
  SELECT rule, mean, CASE WHEN between_hosts > 0 THEN least(greatest(mean * (1 - mean) / between_hosts - 1, 2), 1000) ELSE 1000 END AS strength FROM (
    SELECT rule, mean, spread - mean * (1 - mean) * inverse AS between_hosts FROM (
      SELECT rule, sum(bad) / sum(n) AS mean, avg((bad / n) * (bad / n)) - 2 * sum(bad) / sum(n) * avg(bad / n) + (sum(bad) / sum(n)) * (sum(bad) / sum(n)) AS spread, avg(1 / n) AS inverse
      FROM host GROUP BY rule))),
bad AS (
  SELECT DISTINCT coalesce(source, '') AS source, source IS NULL AS none FROM (SELECT *, (bad + mean * strength) / (n + strength) AS rate FROM host JOIN prior USING (rule))
  WHERE rate - 2 * sqrt(rate * (1 - rate) / (n + strength + 1)) > greatest(0.2, least(3 * mean, 0.5))),
judged AS (
  SELECT f.*, fails_short OR fails_repeats AS base_failed, NOT (fails_short OR fails_repeats) AND bad.source IS NULL AS kept
  FROM f LEFT JOIN bad ON coalesce(f.source, '') = bad.source AND (f.source IS NULL) = bad.none)
"""

OP7 = "WITH " + QUALITY_MEASURES.format(docs="documents") + "SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept FROM judged"


#: Lines that stay: no earlier line is equal, or of 20 characters as well and one edit away. Two lines with one edit
#: share their first half or their second one, at the length of the shorter.
LINE_DEDUP = r"""
l AS (
  SELECT doc_id, no, line, length(line) AS n FROM (
    SELECT doc_id, unnest(lines) AS line, generate_subscripts(lines, 1) AS no FROM (SELECT doc_id, string_split(text, chr(10)) AS lines FROM {docs} WHERE text IS NOT NULL))),
c AS (SELECT *, regexp_matches(line, '[^ \t\n\x0B\f\r]') AS comparable FROM l),
d AS (SELECT line, min(n) AS n, min((doc_id, no)) AS first FROM c WHERE comparable GROUP BY line),
k AS (
  SELECT line, first, n, 'h' || len || ':' || line[1:len // 2] AS key FROM d, unnest([n, n - 1]) AS t(len) WHERE n >= 20
  UNION ALL SELECT line, first, n, 't' || len || ':' || line[n - (len - len // 2) + 1:n] FROM d, unnest([n, n - 1]) AS t(len) WHERE n >= 20),
gone AS (SELECT DISTINCT x.line FROM k x JOIN k y ON x.key = y.key AND y.first < x.first WHERE levenshtein(x.line, y.line) <= 1),
stay AS (SELECT first.doc_id AS doc_id, first.no AS no FROM (SELECT {{'doc_id': first[1], 'no': first[2]}} AS first FROM d WHERE line NOT IN (SELECT line FROM gone))),
left_lines AS (
  SELECT c.doc_id, string_agg(c.line, chr(10) ORDER BY c.no) AS text, count(*) AS n FROM c LEFT JOIN stay s ON c.doc_id = s.doc_id AND c.no = s.no
  WHERE NOT c.comparable OR s.no IS NOT NULL GROUP BY c.doc_id),
deduped AS (
  SELECT o.doc_id, CASE WHEN o.text IS NOT NULL THEN coalesce(left_lines.text, '') END AS text, CASE WHEN o.text IS NULL THEN 0 ELSE len(string_split(o.text, chr(10))) END::BIGINT AS n_lines,
         CASE WHEN o.text IS NULL THEN 0 ELSE len(string_split(o.text, chr(10))) - coalesce(left_lines.n, 0) END::BIGINT AS n_removed
  FROM {docs} o LEFT JOIN left_lines ON o.doc_id = left_lines.doc_id)
"""

OP3 = "WITH " + LINE_DEDUP.format(docs="documents") + "SELECT doc_id, text, n_lines, n_removed FROM deduped"


def oracle_sql() -> dict[str, str]:
    return {"op3_line_dedup": OP3, "op7_quality": OP7}
