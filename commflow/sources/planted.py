"""Networks with planted communities on ids of given tables.

All draws are coins from md5, so that SQL engines agree on every edge.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from commflow.sources.tables import read

STEPS = 10


def coin(*parts: Column) -> Column:
    """A number in 0..1 that depends on the parts alone."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[p.cast("string") for p in parts])), 1, 8), 16, 10).cast("long") / F.lit(float(1 << 32))


def fixed_truth(spark: SparkSession, sf_dir: str, seed: int = 1, steps: int = STEPS, movers: int = 3) -> DataFrame:
    """Four groups of 32; at each step the three members of each group with the least coins move to another group."""
    start = read(spark, sf_dir, "customer").where("c_custkey < 128").select(F.col("c_custkey").alias("node"), (F.col("c_custkey") % 4).cast("long").alias("community"))
    from pyspark.sql import Window

    now, out = start, start.select(F.lit(0).alias("t"), "node", "community")
    for t in range(1, steps):
        rank = F.row_number().over(Window.partitionBy("community").orderBy(coin(F.lit(seed), F.lit(t), F.col("node")), "node"))
        step = 1 + F.floor(coin(F.lit(seed), F.lit(t), F.col("node"), F.lit("to")) * 3).cast("long")
        now = now.withColumn("r", rank).select("node", F.when(F.col("r") <= movers, (F.col("community") + step) % 4).otherwise(F.col("community")).alias("community"))
        out = out.unionByName(now.select(F.lit(t).alias("t"), "node", "community"))
    return out


def fixed_edges(truth: DataFrame, z: float, seed: int = 1, size: int = 32, groups: int = 4, degree: float = 16) -> DataFrame:
    """Edges inside a group and between groups so that z of ``degree`` neighbours are outside."""
    p_in, p_out = (degree - z) / (size - 1), z / (size * (groups - 1))
    a = truth.select("t", F.col("node").alias("src"), F.col("community").alias("c1"))
    b = truth.select("t", F.col("node").alias("dst"), F.col("community").alias("c2"))
    pairs = a.join(b, "t").where("src < dst")
    p = F.when(F.col("c1") == F.col("c2"), F.lit(p_in)).otherwise(F.lit(p_out))
    return pairs.where(coin(F.lit(seed), F.col("t"), F.col("src"), F.col("dst")) < p).select("t", "src", "dst", F.lit(1.0).alias("weight"))


def variable_truth(spark: SparkSession, sf_dir: str, scale: int = 1) -> DataFrame:
    """Four groups of 64 at first; new groups of 32 (8 from each) begin at steps 1..4 and last five steps;
    16 nodes leave and 16 arrive at every step from 1 on. ``scale`` repeats the whole with other ids."""
    ids = read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id")).where(f"id < {400 * scale}")
    rows = ids.select("id", (F.col("id") % 400).alias("k"), F.floor(F.col("id") / 400).cast("long").alias("copy"))
    rows = rows.crossJoin(spark.range(STEPS).select(F.col("id").cast("int").alias("t")))
    # ids 0..255 are there first; step t takes the 16 lowest ids away and brings 16 new ones
    rows = rows.where("k >= 16 * t AND k < 256 + 16 * t")
    home = F.col("k") % 4
    born = F.floor((F.col("k") - 144) / 32) + 1  # ids 144..271 supply the four new groups
    away = (F.col("k") >= 144) & (F.col("k") < 272) & (F.col("t") >= born) & (F.col("t") < born + 5)
    community = F.when(away, 4 + born).otherwise(home) + F.col("copy") * 100
    return rows.select("t", F.col("id").alias("node"), community.cast("long").alias("community"))


def variable_edges(truth: DataFrame, z: float, seed: int = 1) -> DataFrame:
    """Mean degree is half of the group's size, z of it outside."""
    from pyspark.sql import Window

    sized = truth.withColumn("size", F.count("*").over(Window.partitionBy("t", "community"))).withColumn("n", F.count("*").over(Window.partitionBy("t")))
    a = sized.select("t", F.col("node").alias("src"), F.col("community").alias("c1"), F.col("size").alias("s1"), "n")
    b = sized.select("t", F.col("node").alias("dst"), F.col("community").alias("c2"))
    p = F.when(F.col("c1") == F.col("c2"), (F.col("s1") / 2 - z) / (F.col("s1") - 1)).otherwise(F.lit(z) / (F.col("n") - F.col("s1")))
    pairs = a.join(b, "t").where("src < dst")
    return pairs.where(coin(F.lit(seed), F.col("t"), F.col("src"), F.col("dst")) < p).select("t", "src", "dst", F.lit(1.0).alias("weight"))


def variable_edges_in(truth: DataFrame, z: float, seed: int = 1) -> DataFrame:
    """``variable_edges`` of a scaled network: outside neighbours come from the same copy, so pairs grow with copies, not with their square."""
    part = truth.withColumn("copy", F.floor(F.col("community") / 100))
    from pyspark.sql import Window

    sized = part.withColumn("size", F.count("*").over(Window.partitionBy("t", "community"))).withColumn("n", F.count("*").over(Window.partitionBy("t", "copy")))
    a = sized.select("t", "copy", F.col("node").alias("src"), F.col("community").alias("c1"), F.col("size").alias("s1"), "n")
    b = sized.select("t", "copy", F.col("node").alias("dst"), F.col("community").alias("c2"))
    p = F.when(F.col("c1") == F.col("c2"), (F.col("s1") / 2 - z) / (F.col("s1") - 1)).otherwise(F.lit(z) / (F.col("n") - F.col("s1")))
    pairs = a.join(b, ["t", "copy"]).where("src < dst")
    return pairs.where(coin(F.lit(seed), F.col("t"), F.col("src"), F.col("dst")) < p).select("t", "src", "dst", F.lit(1.0).alias("weight"))


def league_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """179 teams in eleven conferences."""
    return read(spark, sf_dir, "part").where("p_partkey < 179").select(F.lit(0).alias("t"), F.col("p_partkey").alias("node"), (F.col("p_partkey") % 11).cast("long").alias("community"))


def league_edges(truth: DataFrame, seed: int = 1) -> DataFrame:
    """About eleven games a team, eight of them inside its conference."""
    a = truth.select("t", F.col("node").alias("src"), F.col("community").alias("c1"))
    b = truth.select("t", F.col("node").alias("dst"), F.col("community").alias("c2"))
    p = F.when(F.col("c1") == F.col("c2"), F.lit(8 / 15.3)).otherwise(F.lit(3 / 162.7))
    return a.join(b, "t").where("src < dst").where(coin(F.lit(seed), F.col("t"), F.col("src"), F.col("dst")) < p).select("t", "src", "dst", F.lit(1.0).alias("weight"))
