"""Dynamic networks over the given tables: edges(t, src, dst, weight), src < dst."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from commflow.sources.tables import read

ORIGIN = 1704067200  # 2024-01-01
SNAPSHOT = 3 * 86400


def seconds(column: str = "ts"):
    """Whole seconds since the epoch, rounded down."""
    return F.floor(F.unix_micros(column) / 1_000_000).cast("long")


def pairs_within(members: DataFrame, cell: list[str]) -> DataFrame:
    """(t, src, dst, weight): nodes that share cells, and how many; t is one of the cell's columns."""
    left = members.withColumnRenamed("node", "src")
    right = members.withColumnRenamed("node", "dst")
    return left.join(right, cell).where("src < dst").groupBy("t", "src", "dst").agg(F.count("*").cast("double").alias("weight"))


def user_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(t, bucket, event_type, node): who did what when, in buckets that shrink as users grow."""
    events = read(spark, sf_dir, "events").select("user_id", "event_type", seconds().alias("s"), F.unix_micros("ts").alias("us"))
    width = events.agg(F.greatest(F.lit(1).cast("long"), (F.lit(90_000_000_000) / F.count_distinct("user_id")).cast("long")).alias("width"))  # microseconds
    rows = events.crossJoin(F.broadcast(width))  # one row
    t = F.floor((F.col("s") - ORIGIN) / SNAPSHOT).cast("int")
    return rows.select(t.alias("t"), F.expr("us div width").alias("bucket"), "event_type", F.col("user_id").alias("node")).distinct()


def user_coactivity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users active in one (time bucket, event type); ten snapshots of three days."""
    return pairs_within(user_cells(spark, sf_dir), ["t", "bucket", "event_type"])


def _by_order(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    orders = read(spark, sf_dir, "orders").select("o_orderkey", (F.year("o_orderdate") - 1995).cast("int").alias("t"))
    lines = read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.col(key).alias("node")).distinct()
    return lines.join(orders, "o_orderkey")


def part_copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts bought in one order; one snapshot a year."""
    return pairs_within(_by_order(spark, sf_dir, "l_partkey"), ["t", "o_orderkey"])


def supplier_cosupply(spark: SparkSession, sf_dir: str, least: float = 6) -> DataFrame:
    """Suppliers that share at least so many orders in a year."""
    return pairs_within(_by_order(spark, sf_dir, "l_suppkey"), ["t", "o_orderkey"]).where(F.col("weight") >= least)


def customer_copart(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers who bought one part in one quarter."""
    orders = read(spark, sf_dir, "orders")
    t = ((F.year("o_orderdate") - 1995) * 4 + F.quarter("o_orderdate") - 1).cast("int")
    orders = orders.select("o_orderkey", F.col("o_custkey").alias("node"), t.alias("t"))
    lines = read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey")
    return pairs_within(lines.join(orders, "o_orderkey").select("t", "l_partkey", "node").distinct(), ["t", "l_partkey"])


def doc_nearcopy(spark: SparkSession, sf_dir: str, least: int = 1, most_docs: int = 50, length: int = 30) -> DataFrame:
    """Documents that share long lines. A line of more than ``most_docs`` documents ties each of them to the first alone, so edges grow with documents."""
    lines = read(spark, sf_dir, "documents").select(F.lit(0).alias("t"), F.col("doc_id").alias("node"), F.explode(F.split("text", "\n")).alias("line"))
    lines = lines.where(F.length("line") > length).select("t", "node", F.md5("line").alias("line")).distinct()
    some = lines.groupBy("line").agg(F.count("*").alias("n"), F.min("node").alias("first")).where("n > 1")
    few = pairs_within(lines.join(some.where(F.col("n") <= most_docs), "line", "left_semi"), ["t", "line"])
    star = lines.join(some.where(F.col("n") > most_docs), "line").where("node <> first").groupBy("t", F.col("first").alias("src"), F.col("node").alias("dst")).agg(F.count("*").cast("double").alias("weight"))
    return few.unionByName(star).groupBy("t", "src", "dst").agg(F.sum("weight").alias("weight")).where(F.col("weight") >= least)


def vector_knn(spark: SparkSession, sf_dir: str, k: int = 8, block_rows: int = 2048) -> DataFrame:
    """Each vector and its k nearest by cosine, exactly: every block of vectors against every other, k kept of each.

    A task holds two blocks; what is shuffled on is k rows for each vector and
    block, not each pair. Ties go to the smaller id.
    """
    v = read(spark, sf_dir, "embeddings").select("vec_id", F.expr("transform(embedding, x -> CAST(x AS DOUBLE))").alias("v"))
    blocks = max(1, -(-v.count() // block_rows))
    v = v.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    left = v.select("vec_id", "v", F.col("block").alias("p"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("q"))
    right = v.select("vec_id", "v", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("p"), F.col("block").alias("q"))

    def nearest(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({"a": [], "b": [], "cosine": []})
        unit = [np.stack(f["v"].to_numpy()) for f in (a, b)]
        size = [np.sqrt((x * x).sum(1)) for x in unit]
        score = np.round(unit[0] @ unit[1].T / (size[0][:, None] * size[1]), 6)
        ids = a["vec_id"].to_numpy(), b["vec_id"].to_numpy()
        score[ids[0][:, None] == ids[1]] = -9
        best = np.lexsort((np.broadcast_to(ids[1], score.shape), -score))[:, :k]
        rows = np.repeat(np.arange(len(a)), best.shape[1])
        out = pd.DataFrame({"a": ids[0][rows], "b": ids[1][best.ravel()], "cosine": score[rows, best.ravel()]})
        return out[out.cosine > -9]

    scored = left.groupBy("p", "q").cogroup(right.groupBy("p", "q")).applyInPandas(nearest, "a long, b long, cosine double")
    best = scored.withColumn("r", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("cosine"), "b"))).where(F.col("r") <= k)
    return best.select(F.lit(0).alias("t"), F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), F.col("cosine").alias("weight")).distinct()


def nodes_of(edges: DataFrame) -> DataFrame:
    """(t, node): every endpoint."""
    return edges.select("t", F.explode(F.array("src", "dst")).alias("node")).distinct()


def conversation_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(role, next_role, n): what follows what in conversations."""
    turns = read(spark, sf_dir, "conversations").withColumn("next_role", F.lead("role").over(Window.partitionBy("conv_id").orderBy("turn")))
    return turns.where("next_role IS NOT NULL").groupBy("role", "next_role").agg(F.count("*").alias("n"))
