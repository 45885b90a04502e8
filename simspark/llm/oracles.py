"""DuckDB twins of the operators that SQL can express."""

from __future__ import annotations

from simspark.llm.rules import STOP_WORDS

_SPACE = "concat(" + ", ".join(f"chr({c})" for c in (32, 9, 10, 11, 12, 13)) + ")"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

LINE_DEDUP = f"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT rid, doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) AS pos FROM d),
k AS (SELECT *, translate(trim(line, {_SPACE}), '{_UPPER}', '{_LOWER}') AS key FROM l),
f AS (SELECT key FROM (SELECT DISTINCT rid, key FROM k WHERE key <> '') GROUP BY key HAVING count(*) >= 10)
SELECT doc_id, count(*) AS n_lines, count(f.key) AS n_dropped, sha256(coalesce(string_agg(CASE WHEN f.key IS NULL THEN line END, chr(10) ORDER BY pos), '')) AS kept_sha256
FROM k LEFT JOIN f USING (key) GROUP BY rid, doc_id"""

_STOP = "|".join(sorted(set(STOP_WORDS)))
RULES = rf"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT *, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d),
g AS (SELECT rid, i, array_to_string(w[i:i + 4], ' ') AS g FROM (SELECT rid, w, unnest(range(1, len(w) - 3)) AS i FROM w WHERE len(w) >= 5)),
r AS (SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest(range(i, i + 5)) AS p FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, g) AS c FROM g) WHERE c > 1) GROUP BY rid),
m AS (SELECT doc_id, len(w) AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars, length(t) - length(translate(t, '#*$%&|<>', '')) AS n_symbols,
 len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words, len(ls) AS n_lines,
 len(list_filter(w, lambda x: regexp_full_match(lower(x), '(?s)({_STOP})([,.;:!?].*)?'))) AS n_stop FROM w LEFT JOIN r USING (rid)),
v AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed, list_filter([
 CASE WHEN n_words < 10 THEN 'few_words' END,
 CASE WHEN 100 * coalesce(n_repeat_words / nullif(n_words, 0), 0) > 20 THEN 'repeated_windows' END,
 CASE WHEN n_words >= 10 AND (word_chars / n_words < 1.5 OR word_chars / n_words > 30) THEN 'word_length' END,
 CASE WHEN n_words >= 10 AND n_symbols / n_words > 0.5 THEN 'symbols' END,
 CASE WHEN n_words >= 10 AND n_dup_lines / n_lines > 0.6 THEN 'repeated_lines' END,
 CASE WHEN n_words >= 300 AND n_stop / n_words < 0.002 THEN 'stop_words' END], lambda x: x IS NOT NULL) AS failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND len(failed) = 0 AS kept, array_to_string(failed, ',') AS failed_rules FROM v"""
