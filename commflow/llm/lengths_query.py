"""Query of operator 2."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from commflow.llm import lengths
from commflow.llm.shared import read_table
from commflow.llm.token_files_query import vocabulary


def op2_length_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every encoded length of the documents with its sums."""
    docs = read_table(spark, sf_dir, "documents").select("text")
    return lengths.suffix_sums(lengths.histogram(docs, vocabulary("byte_bpe_50k.tiktoken")))


QUERIES = {"op2_length_histogram": op2_length_histogram}
ORACLES: dict[str, str] = {}
