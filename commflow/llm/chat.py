"""Operator 1: multi-party perspective rotation, in DataFrame functions only.

For every participant of a conversation the dialogue is rendered once with that
speaker as the assistant and all others as named users. Only the assistant's
turns carry loss: ``mask`` has 1 for them and 0 for all else, turn by turn, and
``trained`` gives the characters of ``rendered`` that they are (from-end, end
excluded). System turns are instructions: they stay system turns for everyone,
and system is no participant.

A turn begins with ``<|name|>``. What looks like that within a text is told apart
by one more backslash between ``<`` and ``|``, so a text cannot forge a turn and
the text can be had back; in a name, the characters ``\\ , < | >`` and line ends
are preceded by a backslash.

A dialogue comes in parts of ``part_turns`` turn numbers, and a part in pieces
of ``part_turns`` turns, so that neither a very long one nor one with one number
for all its turns is gathered in one place; parts and pieces in order are the
whole dialogue. Turns are ordered by number, then role, then text; null numbers
come first, in a part of their own (-1). A null role is the participant
"unknown", null text is empty. Repeated rows are repeated turns. A conversation
of system turns alone has no participant and no row; a null conv_id is a
conversation of its own. Extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SYSTEM = "system"
PART_TURNS = 256


def rotate(turns: DataFrame, part_turns: int = PART_TURNS) -> DataFrame:
    """conv_id, perspective, part, piece, n_turns, n_trained, roles, mask, trained and rendered.

    ``roles`` is what each turn's speaker is called, ``mask`` whether the turn is
    trained on, ``rendered`` the text of the piece.
    """
    rows = turns.select(
        "conv_id",
        F.col("turn").cast("long").alias("turn"),
        F.coalesce("role", F.lit("unknown")).alias("role"),
        F.coalesce("text", F.lit("")).alias("text"),
    ).withColumn("part", F.coalesce(F.floor(F.col("turn") / part_turns), F.lit(-1)).cast("long"))
    place = F.row_number().over(Window.partitionBy("conv_id", "part").orderBy("turn", "role", "text"))
    rows = rows.withColumn("piece", F.floor((place - 1) / part_turns).cast("long"))
    safe = rows.select(
        "conv_id",
        "part",
        "piece",
        "turn",
        "role",
        F.regexp_replace("role", r"([\\,<|>\n])", r"\\$1").alias("name"),
        "text",
        F.regexp_replace("text", r"<(\\*)\|", r"<\\$1|").alias("shown"),
    )
    parts = safe.groupBy("conv_id", "part", "piece").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text", "name", "shown"))).alias("turns"))
    people = rows.where(F.col("role") != SYSTEM).select(F.col("conv_id").alias("of"), F.col("role").alias("perspective")).distinct()
    each = parts.join(people, F.col("conv_id").eqNullSafe(F.col("of"))).drop("of")
    return (
        each.select(
            "conv_id",
            "perspective",
            "part",
            "piece",
            F.expr(
                """transform(turns, m -> struct(CASE WHEN m.role = 'system' THEN 'system' WHEN m.role = perspective THEN 'assistant' ELSE concat('user:', m.name) END AS called,
                m.role = perspective AS trained, m.shown AS shown))"""
            ).alias("turns"),
        )
        .select("conv_id", "perspective", "part", "piece", "turns", F.expr("transform(turns, m -> length(m.called) + 6 + length(m.shown))").alias("sizes"))
        .select(
            "conv_id",
            "perspective",
            "part",
            "piece",
            F.size("turns").cast("long").alias("n_turns"),
            F.expr("CAST(size(filter(turns, m -> m.trained)) AS BIGINT)").alias("n_trained"),
            F.expr("array_join(transform(turns, m -> m.called), ',')").alias("roles"),
            F.expr("array_join(transform(turns, m -> CASE WHEN m.trained THEN '1' ELSE '0' END), '')").alias("mask"),
            F.expr(
                """array_join(transform(filter(transform(turns, (m, i) -> struct(m.trained AS trained, aggregate(slice(sizes, 1, i), 0L, (a, n) -> a + n) + length(m.called) + 5 AS first, length(m.shown) AS n)),
                s -> s.trained), s -> concat(CAST(s.first AS STRING), '-', CAST(s.first + s.n AS STRING))), ',')"""
            ).alias("trained"),
            F.expr("array_join(transform(turns, m -> concat('<|', m.called, '|>\\n', m.shown, '\\n')), '')").alias("rendered"),
        )
    )
