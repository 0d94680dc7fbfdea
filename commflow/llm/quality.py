"""Operator 3: line-first cleaning with quality rules, in DataFrame functions only.

Every line of a text is judged first: lines that break a punctuation,
navigation, decoration or boilerplate rule are taken out. A document is then
rejected when the base limits fail or when the removed lines held too large a
share of its words.

Null or empty text has no words: all counts are 0, ``base_failed`` is true and
``kept`` is false. Empty lines break no rule. Repeated rows are judged alike,
each on its own; other columns are passed through, but for those that have the
name of a result, which are replaced. One row
holds one text and nothing is shuffled, so no key can be hot.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Columns that are added; input columns of these names are replaced.
RESULTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_removed_lines", "n_removed_words", "clean_text", "base_failed", "kept")

#: What separates words, and the symbols that are counted.
SPACES = " \\t\\n\\u000B\\u000C\\r"
WORD = "[^\\\\x20\\\\x09-\\\\x0D]+"
SYMBOLS = "#*$%&|<>"

#: Marks that may end a line of prose.
LINE_ENDS = ".!?…;:\"”’»)]。！？"

#: Phrases of notices and page furniture, in lower case.
BOILERPLATE = (
    "all rights reserved",
    "click here",
    "cookie policy",
    "enable javascript",
    "log in to",
    "privacy policy",
    "sign up for",
    "skip to content",
    "subscribe to our",
    "terms of use",
)


@dataclass(frozen=True)
class LineRules:
    """Limits of the rules. Shares are in per cent of the line's words."""

    min_words: int = 50
    max_repeat_percent: int = 50
    short_line_words: int = 20
    navigation_bars: int = 3
    navigation_percent: int = 20
    decoration_symbols: int = 3
    decoration_percent: int = 25
    shouting_marks: int = 5
    shouting_percent: int = 50
    boilerplate_words: int = 40
    max_lost_percent: int = 50


def line_fails(rules: LineRules) -> str:
    """SQL condition on a line ``l.line`` with ``l.n`` words."""
    bars = "(length(l.line) - length(replace(l.line, '|', '')))"
    symbols = f"(length(l.line) - length(translate(l.line, '{SYMBOLS}', '')))"
    marks = "(length(l.line) - length(translate(l.line, '!?', '')))"
    ends = LINE_ENDS.replace("]", "\\\\]")
    return f"""l.n > 0 AND (
        (NOT l.line RLIKE '[{ends}][ \\\\x09-\\\\x0D]*$'
            AND (l.n < {rules.short_line_words} OR NOT l.line RLIKE '[.!?…。！？]'))
        OR ({bars} >= {rules.navigation_bars} AND 100 * {bars} >= {rules.navigation_percent} * l.n)
        OR ({symbols} >= {rules.decoration_symbols} AND 100 * {symbols} >= {rules.decoration_percent} * l.n)
        OR ({marks} >= {rules.shouting_marks} AND 100 * {marks} >= {rules.shouting_percent} * l.n)
        OR (l.n <= {rules.boilerplate_words} AND lower(l.line) RLIKE '{"|".join(BOILERPLATE)}'))"""


def judge(docs: DataFrame, text: str = "text", rules: LineRules = LineRules(), place: int = 24) -> DataFrame:
    """``docs`` with the counts, both verdicts and ``clean_text``.

    Words of three-word windows found twice are counted on sorted arrays of
    packed (hash, place) numbers, the place in ``place`` bits. Should two different
    windows of one text share the packed part of the hash, or a text have more
    words than places, its windows are sorted as they are, so the count is exact.
    """
    same = lambda j, k: f"shiftrightunsigned(get(q_packed, {j}), {place}) = shiftrightunsigned(get(q_packed, {k}), {place})"
    at = lambda j: f"cast(get(q_packed, {j}) & {(1 << place) - 1}L AS INT)"
    trigram = lambda p: f"concat_ws(' ', get(q_words, {p}), get(q_words, {p} + 1), get(q_words, {p} + 2))"
    covered = "aggregate(sequence(1, size({0}) - 1), 3, (a, k) -> a + least(3, get({0}, k) - get({0}, k - 1)))"
    own = [c for c in docs.columns if c not in RESULTS]
    keep = ["q_own"]  # the caller's columns travel in one, out of reach of other names
    step = docs.select(
        F.struct(*[F.col(f"`{c}`") for c in own]).alias("q_own"),
        F.expr(f"coalesce(`{text}`, '')").alias("q_text"),
    )
    step = step.select(
        *keep,
        "q_text",
        F.expr(f"array_remove(split(q_text, '[{SPACES}]+'), '')").alias("q_words"),
        F.expr(f"transform(split(q_text, '\\n'), s -> struct(s AS line, regexp_count(s, '{WORD}') AS n))").alias("q_lines"),
    )
    step = step.select(
        *keep,
        "q_text",
        "q_words",
        F.expr(f"transform(q_lines, l -> struct(l.line AS line, l.n AS n, {line_fails(rules)} AS fails))").alias("q_lines"),
        F.expr("transform(q_words, w -> xxhash64(w))").alias("q_hash"),
    )
    step = step.select(
        *keep,
        "q_text",
        "q_words",
        "q_lines",
        F.expr(
            f"""CASE WHEN size(q_words) BETWEEN 3 AND {1 << place} THEN sort_array(transform(sequence(0, size(q_words) - 3),
            i -> (xxhash64(get(q_hash, i), get(q_hash, i + 1), get(q_hash, i + 2)) & {-(1 << place)}L) | i)) ELSE array() END"""
        ).alias("q_packed"),
    )
    step = step.select(
        *keep,
        "q_text",
        "q_words",
        "q_lines",
        "q_packed",
        F.expr(f"CASE WHEN size(q_packed) > 1 THEN filter(sequence(1, size(q_packed) - 1), j -> {same('j', 'j - 1')}) ELSE array() END").alias("q_twins"),
    )
    step = step.select(
        *keep,
        "q_text",
        "q_words",
        "q_lines",
        F.expr(f"array_sort(array_distinct(flatten(transform(q_twins, j -> array({at('j')}, {at('j - 1')})))))").alias("q_places"),
        F.expr(f"size(q_words) > {1 << place} OR exists(q_twins, j -> {trigram(at('j'))} != {trigram(at('j - 1'))})").alias("q_clash"),
    )
    windows = f"sort_array(transform(sequence(0, size(q_words) - 3), i -> struct({trigram('i')} AS g, i AS p)))"
    step = step.select(
        *keep,
        "q_text",
        "q_words",
        "q_lines",
        "q_places",
        "q_clash",
        F.expr(f"CASE WHEN q_clash THEN {windows} END").alias("q_sorted"),
    )
    equal = "filter(sequence(1, size(q_sorted) - 1), j -> get(q_sorted, j).g = get(q_sorted, j - 1).g)"
    sorted_places = f"array_sort(array_distinct(flatten(transform({equal}, j -> array(get(q_sorted, j).p, get(q_sorted, j - 1).p)))))"
    step = step.select(
        *keep,
        "q_text",
        "q_words",
        "q_lines",
        F.expr(f"CASE WHEN q_clash THEN {sorted_places} ELSE q_places END").alias("q_places"),
    )
    # A filter on a verdict must not sink below the arrays: it would carry the whole computation along,
    # once for each use. The task's number, times 0, keeps it above.
    lines_with_words = "filter(q_lines, l -> l.n > 0)"
    step = step.select(
        "q_own.*",
        F.expr("size(q_words) + 0L * spark_partition_id()").alias("n_words"),
        F.expr(f"CAST(length(translate(q_text, '{SPACES}', '')) AS BIGINT)").alias("word_chars"),
        F.expr(f"CAST(length(q_text) - length(translate(q_text, '{SYMBOLS}', '')) AS BIGINT)").alias("n_symbols"),
        F.expr(f"CAST(size({lines_with_words}) - size(array_distinct(transform({lines_with_words}, l -> l.line))) AS BIGINT)").alias("n_dup_lines"),
        F.expr(f"CAST(CASE WHEN size(q_places) = 0 THEN 0 WHEN size(q_places) = 1 THEN 3 ELSE {covered.format('q_places')} END AS BIGINT)").alias("n_repeat_words"),
        F.expr("CAST(size(filter(q_lines, l -> l.fails)) AS BIGINT)").alias("n_removed_lines"),
        F.expr("aggregate(filter(q_lines, l -> l.fails), 0L, (a, l) -> a + l.n)").alias("n_removed_words"),
        F.expr("array_join(transform(filter(q_lines, l -> NOT l.fails), l -> l.line), '\\n')").alias("clean_text"),
    )
    failed = (F.col("n_words") < rules.min_words) | (100 * F.col("n_repeat_words") > rules.max_repeat_percent * F.col("n_words"))
    step = step.withColumn("base_failed", failed)
    return step.withColumn("kept", ~F.col("base_failed") & (100 * F.col("n_removed_words") <= rules.max_lost_percent * F.col("n_words")))
