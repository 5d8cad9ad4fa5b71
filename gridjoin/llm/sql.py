"""The same results in DuckDB's SQL, for the operators that it can express on whole tables: licenses, quality rules, repeated strings."""

from __future__ import annotations

from gridjoin.llm.licenses import BASE, SEPARATORS, rules
from gridjoin.llm.quality import LEFT_SHARE, LEFT_WORDS, LINE_DOCS, LINE_SHARE
from gridjoin.llm.suffix_dedup import LENGTH

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORD = r"[^\x20\x09-\x0D]+"


def licenses() -> str:
    """Rules apply to words with two blanks between them, and take one blank on either side: what lookaround does in the operator."""
    phrases = ", ".join(f"({p.split()}, '{label}')" for p, label in BASE.items())
    ruled = ", ".join(f"({i}, ' {keyword}', ' ' || '(?:{p[9:-6].replace(' ', '  ')})' || ' ', '{label}', {c}::DOUBLE)" for i, keyword, p, label, c in rules())
    keywords = "|".join(sorted({keyword for _, keyword, *_ in rules()}))
    return f"""
WITH docs AS MATERIALIZED (
  SELECT row_number() OVER () AS r, doc_id, translate(trim(regexp_replace(coalesce(text, ''), '{SEPARATORS}', ' ', 'g')), '{_UPPER}', '{_LOWER}') AS plain FROM documents),
words AS MATERIALIZED (SELECT r, doc_id, plain, CASE WHEN plain = '' THEN [] ELSE string_split(plain, ' ') END AS ws FROM docs),
phrases(p, label) AS (VALUES {phrases}),
places AS (SELECT r, i - 1 AS start, label FROM (SELECT r, ws, unnest(range(1, len(ws) + 1)) AS i FROM words) JOIN phrases ON ws[i] = p[1] AND ws[i:i + len(p) - 1] = p),
base AS (SELECT r, count(*) AS n_base, min(start) AS first_word, max(start) AS last_word, list(DISTINCT label) AS labels FROM places GROUP BY r),
rules(rule, keyword, pattern, label, confidence) AS (VALUES {ruled}),
wide AS MATERIALIZED (SELECT r, ' ' || array_to_string(ws, '  ') || ' ' AS text FROM words WHERE regexp_matches(plain, '(?:^| )(?:{keywords})')),
met AS MATERIALIZED (SELECT r, rule, label, confidence, text, pattern, regexp_extract_all(text, pattern) AS hits FROM wide JOIN rules ON contains(text, keyword)),
found AS MATERIALIZED (SELECT r, rule, label, confidence, hits, string_split_regex(text, pattern) AS gaps FROM met WHERE len(hits) > 0),
spots AS (SELECT r, rule, label, confidence, unnest(list_transform(hits, lambda m, i: {{'start': length(array_to_string(gaps[1:i], '')) + length(array_to_string(hits[1:i - 1], '')), 'n': length(m)}})) AS s FROM found),
ends AS (SELECT r, rule, label, confidence, s.start AS first, s.start + s.n AS last FROM spots),
kept AS (SELECT r, label, confidence FROM ends QUALIFY last > coalesce(max(last) OVER (PARTITION BY r ORDER BY first, last DESC, rule ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1)),
told AS (SELECT r, list(DISTINCT label) AS labels, max(confidence) AS score FROM kept GROUP BY r)
SELECT doc_id, len(ws) AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word,
  array_to_string(list_sort(coalesce(base.labels, [])), ',') AS base_labels,
  array_to_string(list_sort(list_distinct(list_concat(coalesce(base.labels, []), coalesce(told.labels, [])))), ',') AS labels,
  greatest(coalesce(score, 0.0::DOUBLE), CASE WHEN n_base > 0 THEN 0.6::DOUBLE ELSE 0.0::DOUBLE END) AS score
FROM words LEFT JOIN base USING (r) LEFT JOIN told USING (r)"""


def quality_rules() -> str:
    return rf"""
WITH docs AS MATERIALIZED (
  SELECT row_number() OVER () AS r, doc_id, coalesce(source, '') AS host, coalesce(text, '') AS text FROM documents),
words AS MATERIALIZED (SELECT r, regexp_extract_all(text, '{_WORD}') AS ws FROM docs),
windows AS (SELECT r, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS w FROM (SELECT r, ws, unnest(range(1, len(ws) - 1)) AS i FROM words)),
again AS (SELECT r, i FROM windows QUALIFY count(*) OVER (PARTITION BY r, w) > 1),
repeated AS (SELECT r, sum(i + 3 - greatest(i, before)) AS n FROM (SELECT r, i, coalesce(lag(i) OVER (PARTITION BY r ORDER BY i) + 3, 0) AS before FROM again) GROUP BY r),
lines AS MATERIALIZED (SELECT r, host, line, array_to_string(regexp_extract_all(translate(line, '{_UPPER}123456789', '{_LOWER}000000000'), '{_WORD}'), ' ') AS norm
  FROM (SELECT r, host, unnest(string_split(text, chr(10))) AS line FROM docs) WHERE regexp_matches(line, '{_WORD}')),
equal_lines AS (SELECT r, count(*) - count(DISTINCT line) AS n FROM lines GROUP BY r),
hosts AS (SELECT host, count(*) AS n FROM docs GROUP BY host),
frequent AS (SELECT host, norm FROM lines JOIN hosts USING (host) GROUP BY host, norm, hosts.n HAVING count(DISTINCT r) > {LINE_DOCS} AND count(DISTINCT r) > {LINE_SHARE} * hosts.n),
lost AS (SELECT r, sum(len(string_split(norm, ' '))) AS n FROM lines JOIN frequent USING (host, norm) GROUP BY r),
rated AS (SELECT doc_id, len(ws) AS n_words, length(array_to_string(ws, '')) AS word_chars, len(regexp_extract_all(text, '[#*$%&|<>]')) AS n_symbols,
  coalesce(equal_lines.n, 0) AS n_dup_lines, coalesce(repeated.n, 0)::BIGINT AS n_repeat_words, (len(ws) - coalesce(lost.n, 0))::BIGINT AS words_left
  FROM docs JOIN words USING (r) LEFT JOIN equal_lines USING (r) LEFT JOIN repeated USING (r) LEFT JOIN lost USING (r)),
failed AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM rated)
SELECT *, NOT base_failed AND words_left >= {LEFT_WORDS} AND words_left >= {LEFT_SHARE} * n_words AS kept FROM failed"""


def repeated_strings(words: int = 51) -> str:
    return f"""
WITH docs AS MATERIALIZED (SELECT row_number() OVER () AS r, doc_id, encode(coalesce(text, '')) AS b, regexp_extract_all(coalesce(text, ''), '{_WORD}') AS ws FROM documents),
windows AS (SELECT r, i, md5(b[i:i + {LENGTH - 1}]) AS h FROM (SELECT r, b, unnest(range(1, octet_length(b) - {LENGTH - 2})) AS i FROM docs)),
again AS (SELECT r, i FROM windows QUALIFY count(*) OVER (PARTITION BY h) > 1),
marked AS (SELECT r, i, coalesce(i > lag(i) OVER (PARTITION BY r ORDER BY i) + {LENGTH}, true)::INT AS fresh FROM again),
numbered AS (SELECT r, i, sum(fresh) OVER (PARTITION BY r ORDER BY i) AS g FROM marked),
runs AS MATERIALIZED (SELECT r, g, min(i) AS a, max(i) + {LENGTH} AS z FROM numbered GROUP BY r, g),
sums AS (SELECT r, sum(z - a)::BIGINT AS n_removed, count(*) AS n_spans FROM runs GROUP BY r),
gaps AS (SELECT r, coalesce(lag(z) OVER (PARTITION BY r ORDER BY a), 1) AS a, a AS z FROM runs UNION ALL SELECT r, max(z), NULL FROM runs GROUP BY r),
left_over AS (SELECT r, unhex(string_agg(hex(b[gaps.a:coalesce(gaps.z - 1, octet_length(b))]), '' ORDER BY gaps.a)) AS kept FROM gaps JOIN docs USING (r) GROUP BY r),
passages AS (SELECT r, i, md5(array_to_string(ws[i:i + {words - 1}], ' ')) AS h FROM (SELECT r, ws, unnest(range(1, len(ws) - {words - 2})) AS i FROM docs)),
told AS (SELECT r, i FROM passages QUALIFY count(*) OVER (PARTITION BY h) > 1),
told_marked AS (SELECT r, i, coalesce(i > lag(i) OVER (PARTITION BY r ORDER BY i) + {words}, true)::INT AS fresh FROM told),
told_numbered AS (SELECT r, i, sum(fresh) OVER (PARTITION BY r ORDER BY i) AS g FROM told_marked),
told_sums AS (SELECT r, count(*) AS n_passages, sum(n)::BIGINT AS passage_words FROM (SELECT r, max(i) + {words} - min(i) AS n FROM told_numbered GROUP BY r, g) GROUP BY r)
SELECT doc_id, octet_length(b) AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(coalesce(kept, b)) AS kept_sha256,
  coalesce(n_passages, 0) AS n_passages, coalesce(passage_words, 0) AS passage_words
FROM docs LEFT JOIN sums USING (r) LEFT JOIN left_over USING (r) LEFT JOIN told_sums USING (r)"""
