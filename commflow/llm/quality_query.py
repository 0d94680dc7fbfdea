"""Query of operator 3 and its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from commflow.llm.quality import BOILERPLATE, LINE_ENDS, SYMBOLS, LineRules, judge
from commflow.llm.shared import read_table

DIGEST = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_removed_lines", "n_removed_words"]


def op3_line_cleaning(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and verdicts of every document."""
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    return judge(docs).select(*DIGEST)


def _sql(r: LineRules = LineRules()) -> str:
    ends = LINE_ENDS.replace("]", "\\]")
    count = lambda marks: f"length(l) - length(translate(l, '{marks}', ''))"
    return f"""
WITH base AS (
    SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents
), trigrams AS (
    SELECT doc_id, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS g
    FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM base WHERE len(w) >= 3)
), twice AS (
    SELECT doc_id, i FROM trigrams QUALIFY count(*) OVER (PARTITION BY doc_id, g) > 1
), repeats AS (
    SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM twice) GROUP BY doc_id
), lines AS (
    SELECT doc_id, l, len(regexp_extract_all(l, '[^\\x20\\x09-\\x0D]+')) AS n FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS l FROM base)
), judged AS (
    SELECT doc_id, l, n, (
        (NOT regexp_matches(l, '[{ends}][ \\x09-\\x0D]*$') AND (n < {r.short_line_words} OR NOT regexp_matches(l, '[.!?…。！？]')))
        OR ({count('|')} >= {r.navigation_bars} AND 100 * ({count('|')}) >= {r.navigation_percent} * n)
        OR ({count(SYMBOLS)} >= {r.decoration_symbols} AND 100 * ({count(SYMBOLS)}) >= {r.decoration_percent} * n)
        OR ({count('!?')} >= {r.shouting_marks} AND 100 * ({count('!?')}) >= {r.shouting_percent} * n)
        OR (n <= {r.boilerplate_words} AND regexp_matches(lower(l), '{"|".join(BOILERPLATE)}'))
    ) AS fails FROM lines WHERE n > 0
), by_doc AS (
    SELECT doc_id, count(*) - count(DISTINCT l) AS dup, count_if(fails) AS gone, coalesce(sum(n) FILTER (fails), 0) AS lost FROM judged GROUP BY doc_id
), counted AS (
    SELECT b.doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars,
        length(t) - length(translate(t, '{SYMBOLS}', '')) AS n_symbols, coalesce(dup, 0) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words,
        coalesce(gone, 0) AS n_removed_lines, coalesce(lost, 0) AS n_removed_words
    FROM base b LEFT JOIN by_doc d ON b.doc_id = d.doc_id LEFT JOIN repeats r ON b.doc_id = r.doc_id
)
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
    n_repeat_words::BIGINT AS n_repeat_words, (n_words < {r.min_words} OR 100 * n_repeat_words > {r.max_repeat_percent} * n_words) AS base_failed,
    NOT (n_words < {r.min_words} OR 100 * n_repeat_words > {r.max_repeat_percent} * n_words) AND 100 * n_removed_words <= {r.max_lost_percent} * n_words AS kept,
    n_removed_lines::BIGINT AS n_removed_lines, n_removed_words::BIGINT AS n_removed_words
FROM counted"""


QUERIES = {"op3_line_cleaning": op3_line_cleaning}
ORACLES = {"op3_line_cleaning": _sql()}
