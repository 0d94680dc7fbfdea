"""Query of operator 5."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from commflow.llm import token_files
from commflow.llm.shared import read_table


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    """Path of a public tokenizer's file."""
    from commflow import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Place, length and checksum of every document's ids, read back from the files."""
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    return token_files.read(token_files.write(docs, vocabulary()))


QUERIES = {"op5_token_files": op5_token_files}
ORACLES: dict[str, str] = {}
