"""Operator 2: exact histogram of encoded lengths, and what follows from it.

Documents are counted by number of tokens. Sums over all longer lengths then
answer, for every context limit L that occurs: how many documents exceed or
reach it, how many tokens they hold, how many tokens are left when every
document is cut at L, and which share of documents L covers.

A null or empty text has 0 tokens. Repeated rows count each time. An empty
table gives no rows. Extra columns are ignored. Counts are added up in each
task before they are sent; sums run over the distinct lengths in blocks of
``BLOCK`` lengths first, so no task holds more than a block or the blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.llm.encode import ranked_encoder
from commflow.llm.shared import stored

BLOCK = 4096


def histogram(docs: DataFrame, vocabulary: str) -> DataFrame:
    """n_tokens and n_docs: how many texts have each encoded length."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = ranked_encoder(vocabulary)
        total: dict[int, int] = {}
        for batch in batches:
            for x in batch.column(0):
                n = len(encoder.encode_ordinary(x.as_py() or ""))
                total[n] = total.get(n, 0) + 1
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array(list(total.values()), pa.int64())], names=["n_tokens", "n_docs"])

    counts = docs.select("text").mapInArrow(count, "n_tokens long, n_docs long").groupBy("n_tokens").agg(F.sum("n_docs").alias("n_docs"))
    return stored(counts, "length-histogram")  # used several times, encoded once


def suffix_sums(lengths: DataFrame) -> DataFrame:
    """The histogram with docs_from, tokens_from (at least so long), truncated_total and share_covered."""
    rows = lengths.withColumn("block", F.floor(F.col("n_tokens") / BLOCK))
    blocks = rows.groupBy("block").agg(F.sum("n_docs").alias("d"), F.sum(F.col("n_docs") * F.col("n_tokens")).alias("t"))
    above = Window.orderBy(F.desc("block")).rowsBetween(Window.unboundedPreceding, -1)  # one row for each block of lengths
    both = Window.orderBy(F.desc("block")).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    blocks = blocks.select(
        "block",
        F.coalesce(F.sum("d").over(above), F.lit(0)).alias("d_above"),
        F.coalesce(F.sum("t").over(above), F.lit(0)).alias("t_above"),
        F.sum("d").over(both).alias("d_all"),
        F.sum("t").over(both).alias("t_all"),
    )
    inside = Window.partitionBy("block").orderBy(F.desc("n_tokens")).rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.join(blocks, "block").withColumn("docs_from", F.col("d_above") + F.sum("n_docs").over(inside))
    rows = rows.withColumn("tokens_from", F.col("t_above") + F.sum(F.col("n_docs") * F.col("n_tokens")).over(inside))
    return rows.select(
        "n_tokens",
        "n_docs",
        "docs_from",
        "tokens_from",
        (F.col("t_all") - F.col("tokens_from") + F.col("n_tokens") * F.col("docs_from")).alias("truncated_total"),
        ((F.col("d_all") - F.col("docs_from") + F.col("n_docs")) / F.col("d_all")).alias("share_covered"),
    )


def quantile(sums: DataFrame, share: float) -> DataFrame:
    """The least length that covers at least ``share`` of the documents."""
    return sums.where(F.col("share_covered") >= share).agg(F.min("n_tokens").alias("n_tokens"))


def truncated_total(sums: DataFrame, limit: int) -> DataFrame:
    """Tokens left when every document is cut at ``limit``, whether or not that length occurs."""
    longer = sums.where(F.col("n_tokens") >= limit)
    shorter = sums.where(F.col("n_tokens") < limit)
    kept = shorter.agg(F.coalesce(F.sum(F.col("n_docs") * F.col("n_tokens")), F.lit(0)).alias("kept"))
    return kept.crossJoin(longer.agg((F.coalesce(F.sum("n_docs"), F.lit(0)) * limit).alias("cut"))).select((F.col("kept") + F.col("cut")).alias("total"))


def lengths_numpy(lengths: np.ndarray, limit: int) -> int:
    """The same total from the lengths themselves, for tests."""
    return int(np.minimum(lengths, limit).sum())
