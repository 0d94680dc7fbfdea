"""Query of operator 9."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from commflow.llm import mixture
from commflow.llm.shared import read_table


def op9_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many words the mix takes of every document."""
    return mixture.taken(read_table(spark, sf_dir, "documents"))


QUERIES = {"op9_mixture": op9_mixture}
ORACLES: dict[str, str] = {}
