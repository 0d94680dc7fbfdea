"""Query of operator 10."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from commflow.llm import language_model
from commflow.llm.shared import read_table

#: Words of the longest n-grams.
ORDER = 5


def op10_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of every document under the model of the documents not held out."""
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text").withColumn("held_out", F.coalesce(language_model.held_out(), F.lit(False)))
    model = language_model.train(docs.withColumn("learnt", ~F.col("held_out")), ORDER, "learnt")
    scored = language_model.score_all(model)
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(model.tokens).cast("long").alias("train_tokens"), "base_score", "score")


QUERIES = {"op10_language_model": op10_language_model}
ORACLES: dict[str, str] = {}
