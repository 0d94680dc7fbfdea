"""How well clusters fit the similarities inside and between them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def modularity_sim(clusters: DataFrame, smooth: DataFrame, weight: str = "sigma_s", noise: str = "out") -> DataFrame:
    """(t, q, n_clusters): similarity-weighted modularity over ordered pairs.

    With ``noise='singleton'`` each node in no cluster is a cluster of its own;
    else such nodes count in the totals alone.
    """
    w = smooth.select("t", "src", "dst", F.col(weight).alias("w"))
    total = w.groupBy("t").agg((2 * F.sum("w")).alias("ts"))
    strength = w.select("t", F.explode(F.array("src", "dst")).alias("node"), "w").groupBy("t", "node").agg(F.sum("w").alias("s"))
    member = clusters.select("t", "node", F.col("cluster_id").alias("c"))
    if noise == "singleton":
        alone = strength.select("t", "node").join(member, ["t", "node"], "left_anti").withColumn("c", -F.col("node") - 1)
        member = member.unionByName(alone)
    at = lambda e, c: member.select("t", F.col("node").alias(e), F.col("c").alias(c))
    inside = w.join(at("src", "c"), ["t", "src"]).join(at("dst", "c2"), ["t", "dst"]).where("c = c2").groupBy("t", "c").agg((2 * F.sum("w")).alias("inside"))
    reach = strength.join(member, ["t", "node"]).groupBy("t", "c").agg(F.sum("s").alias("reach"))
    each = reach.join(inside, ["t", "c"], "left").join(total, "t")
    term = F.coalesce("inside", F.lit(0.0)) / F.col("ts") - F.pow(F.col("reach") / F.col("ts"), 2)
    found = each.groupBy("t").agg(F.sum(term).alias("q"), F.count("*").alias("n_clusters"))
    return total.select("t").join(found, "t", "left").select("t", F.coalesce("q", F.lit(0.0)).alias("q"), F.coalesce("n_clusters", F.lit(0)).alias("n_clusters"))


def modularity_edges(clusters: DataFrame, edges: DataFrame, noise: str = "out") -> DataFrame:
    """The same with every edge weighing 1."""
    return modularity_sim(clusters, edges.select("t", "src", "dst").withColumn("one", F.lit(1.0)), "one", noise)


def cut_scores(sides: DataFrame, edges: DataFrame) -> DataFrame:
    """(t, min_max_cut, normalized_cut) of a split in two: sides(t, node, side in 0, 1)."""
    at = lambda e, s: sides.select("t", F.col("node").alias(e), F.col("side").alias(s))
    rows = edges.select("t", "src", "dst").join(at("src", "a"), ["t", "src"]).join(at("dst", "b"), ["t", "dst"])
    cut = F.count_if(F.col("a") != F.col("b"))
    within = lambda k: F.count_if((F.col("a") == k) & (F.col("b") == k))
    sums = rows.groupBy("t").agg(cut.alias("cut"), (2 * within(0)).alias("in0"), (2 * within(1)).alias("in1"))
    return sums.select(
        "t",
        (F.try_divide("cut", "in0") + F.try_divide("cut", "in1")).alias("min_max_cut"),
        (F.try_divide("cut", F.col("cut") + F.col("in0")) + F.try_divide("cut", F.col("cut") + F.col("in1"))).alias("normalized_cut"),
    )
