"""From raw documents to a token file in five stages.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written
as Parquet and read again as the next stage's documents. Null texts are rejected
by the first stage; repeated rows with one id are one document from the second.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from commflow.llm import cut, decontaminate, jaccard, mixture, quality, token_files
from commflow.llm.shared import read_table, stored
from commflow.llm.token_files_query import vocabulary

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the rules, without the lines that failed them."""
    kept = quality.judge(docs.select(*COLUMNS)).where("kept")
    return kept.select("doc_id", F.col("clean_text").alias("text"), "lang", "source", F.length("clean_text").cast("long").alias("n_chars"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group: the one with the smallest id; of rows with one id the one with the least text."""
    first = jaccard.classes(docs).where("doc_id = component_id").select("doc_id").distinct()
    place = F.row_number().over(Window.partitionBy("doc_id").orderBy("text", "lang", "source"))
    return docs.select(*COLUMNS).join(first, "doc_id", "left_semi").withColumn("q_place", place).where("q_place = 1").select(*COLUMNS)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of a test item."""
    found = decontaminate.find(docs.select(*COLUMNS), read_table(spark, sf_dir, "benchmark").select("item_id", "text"))
    return found.where(F.size("hit_words") == 0).select(*COLUMNS)


def source_mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix: one row for each pass over a document, cut to the words taken."""
    docs = docs.select(*COLUMNS)
    _, mix = mixture.pieces(docs)
    return cut.taken_texts(docs, mix).select(*COLUMNS)


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files of the mix, as they read back."""
    return token_files.read(token_files.write(docs, vocabulary()))


STAGES = [
    ("quality rules", quality_rules),
    ("n-gram Jaccard join", near_duplicates),
    ("benchmark decontamination", benchmark_decontamination),
    ("mixing sources to target weights", source_mixture),
    ("token-ID / binary output", token_output),
]

#: The permutations and the tokenizer have no SQL; tests/llm tests the operators behind the stages, and which rows the stages keep.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents."""
    docs = read_table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{k}")
    return docs
