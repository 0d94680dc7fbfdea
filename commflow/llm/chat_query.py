"""Query of operator 1 and its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from commflow.llm.chat import PART_TURNS, rotate
from commflow.llm.shared import read_table


def op1_perspectives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every dialogue from every participant's side."""
    return rotate(read_table(spark, sf_dir, "conversations"))


QUERIES = {"op1_perspectives": op1_perspectives}
ORACLES = {
    "op1_perspectives": rf"""
WITH r AS (SELECT conv_id, turn, coalesce(role, 'unknown') AS role, coalesce(text, '') AS text, coalesce(turn // {PART_TURNS}, -1) AS part FROM conversations),
q AS (SELECT *, (row_number() OVER (PARTITION BY conv_id, part ORDER BY turn NULLS FIRST, role, text) - 1) // {PART_TURNS} AS piece,
    regexp_replace(role, '([\\,<|>\n])', '\\\1', 'g') AS name, regexp_replace(text, '<(\\*)\|', '<\\\1|', 'g') AS shown FROM r),
p AS (SELECT DISTINCT conv_id, role AS perspective FROM r WHERE role <> 'system'),
m AS (SELECT q.*, perspective, CASE WHEN role = 'system' THEN 'system' WHEN role = perspective THEN 'assistant' ELSE 'user:' || name END AS called,
    (role = perspective)::INT AS own FROM q JOIN p ON q.conv_id IS NOT DISTINCT FROM p.conv_id),
n AS (SELECT *, sum(length(called) + 6 + length(shown)) OVER (PARTITION BY conv_id, perspective, part, piece ORDER BY turn NULLS FIRST, role, text
    ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - 1 AS ends FROM m)
SELECT conv_id, perspective, part, piece, count(*)::BIGINT AS n_turns, sum(own)::BIGINT AS n_trained, string_agg(called, ',' ORDER BY turn NULLS FIRST, role, text) AS roles,
    string_agg(own::VARCHAR, '' ORDER BY turn NULLS FIRST, role, text) AS mask,
    coalesce(string_agg((ends - length(shown))::BIGINT || '-' || ends::BIGINT, ',' ORDER BY turn NULLS FIRST, role, text) FILTER (own = 1), '') AS trained,
    string_agg('<|' || called || '|>' || chr(10) || shown || chr(10), '' ORDER BY turn NULLS FIRST, role, text) AS rendered
FROM n GROUP BY conv_id, perspective, part, piece"""
}
