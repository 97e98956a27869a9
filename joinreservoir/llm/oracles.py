"""DuckDB SQL for those operators that SQL can express."""

from __future__ import annotations

from .quality import CLASSES, COMMON, LIST, MIN_CHARS, MIN_WORDS, MOST_CLASS, MOST_WORD

_WORDS = r"list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')"


def quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def near_duplicates(k: int = 5, percent: int = 85) -> str:
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    words = _WORDS.replace("coalesce(text, '')", f"translate(coalesce(text, ''), '{upper}', '{lower}')")
    return f"""
WITH RECURSIVE words AS (SELECT doc_id, {words} AS w FROM documents),
shingles AS (
    SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {k} THEN [array_to_string(w, ' ')]
        ELSE list_transform(range(1, len(w) - {k - 2}), lambda i: array_to_string(w[i:i + {k - 1}], ' ')) END) AS g FROM words),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
pairs AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common FROM shingles a JOIN shingles b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
links AS (SELECT x, y FROM pairs, sizes p, sizes q WHERE p.doc_id = x AND q.doc_id = y AND 100 * common >= {percent} * (p.n + q.n - common)),
reached AS (SELECT doc_id, doc_id AS other FROM documents UNION SELECT r.doc_id, l.y FROM reached r JOIN links l ON r.other = l.x),
least AS (SELECT doc_id, min(other) AS component_id FROM reached GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, component_id, d.doc_id = component_id AS kept
FROM documents d LEFT JOIN sizes s USING (doc_id) JOIN least USING (doc_id)"""


def quality() -> str:
    def characters(c: str) -> str:
        return f"length(solid) - length(translate(solid, {quoted(c)}, ''))"

    classes = ", ".join(characters(c) for c in CLASSES)
    common = ", ".join(f"len(list_filter(low, lambda x: x = {quoted(w)}))" for w in LIST)
    langs = ", ".join(quoted(x) for x in COMMON)
    return rf"""
WITH words AS (SELECT doc_id, CASE WHEN lang IN ({langs}) THEN lang ELSE 'other' END AS lang, coalesce(text, '') AS text, {_WORDS} AS w FROM documents),
base AS (
    SELECT doc_id, lang, w, array_to_string(w, '') AS solid, list_transform(w, lambda x: lower(x)) AS low, len(w) AS n_words,
        list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines,
        CASE WHEN len(w) >= 8 THEN list_transform(range(1, len(w) - 6), lambda i: array_to_string(w[i:i + 7], ' ')) ELSE [] END AS windows FROM words),
spans AS (SELECT doc_id, unnest(windows) AS g, unnest(range(0, len(windows))) AS i FROM base),
twice AS (SELECT doc_id, i FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, g) AS n FROM spans) WHERE n > 1),
repeated AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM twice, range(8) r(j) GROUP BY doc_id),
counts AS (
    SELECT b.doc_id, lang, n_words, length(solid) AS word_chars, [{classes}] AS c, [{common}] AS m, {characters(CLASSES[4])} AS n_symbols,
        len(lines) - len(list_distinct(lines)) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words FROM base b LEFT JOIN repeated r USING (doc_id)),
placed AS (SELECT * REPLACE (CASE WHEN lang = 'other' AND 2 * (word_chars - list_sum(c)) > word_chars THEN 'other script' ELSE lang END AS lang),
    n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM counts),
bins AS (
    SELECT doc_id, lang, 'c' AS kind, unnest(range({len(CLASSES) + 1})) AS bin, unnest(list_append(c, word_chars - list_sum(c))) AS n, base_failed FROM placed
    UNION ALL SELECT doc_id, lang, 'w', unnest(range({len(LIST) + 1})), unnest(list_append(m, n_words - list_sum(m))), base_failed FROM placed),
totals AS (SELECT doc_id, kind, greatest(sum(n), 1) AS total FROM bins GROUP BY ALL),
refs AS (SELECT lang, kind, bin, sum(n) AS n FROM bins WHERE NOT base_failed GROUP BY ALL),
shares AS (SELECT lang, kind, bin, n / greatest(sum(n) OVER (PARTITION BY lang, kind), 1) AS q FROM refs),
terms AS (SELECT doc_id, kind, n / total AS p, q FROM bins JOIN totals USING (doc_id, kind) JOIN shares USING (lang, kind, bin)),
distances AS (
    SELECT doc_id, kind, sqrt(greatest(0, sum(CASE WHEN p > 0 THEN p * log2(2 * p / (p + q)) ELSE 0 END + CASE WHEN q > 0 THEN q * log2(2 * q / (p + q)) ELSE 0 END) / 2)) AS d
    FROM terms GROUP BY ALL),
judged AS (SELECT k.*, a.d AS by_class, b.d AS by_word
    FROM placed k LEFT JOIN distances a ON a.doc_id = k.doc_id AND a.kind = 'c' LEFT JOIN distances b ON b.doc_id = k.doc_id AND b.kind = 'w')
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines,
    CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed,
    NOT base_failed AND (word_chars < {MIN_CHARS} OR coalesce(by_class, 0) <= {MOST_CLASS}) AND (n_words < {MIN_WORDS} OR coalesce(by_word, 0) <= {MOST_WORD}) AS kept
FROM judged"""
