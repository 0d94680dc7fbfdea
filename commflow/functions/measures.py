"""How well groupings agree, and what they cost; all as plain aggregates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def with_noise(grouping: DataFrame, nodes: DataFrame, noise: str = "singleton") -> DataFrame:
    """(t, node, g): every node's group as text; nodes in none are groups of their own, one bag, or left out."""
    rows = nodes.select("t", "node").join(grouping.select("t", "node", F.col(grouping.columns[-1]).cast("string").alias("g")), ["t", "node"], "left")
    if noise == "drop":
        return rows.where("g IS NOT NULL")
    rest = F.lit("noise") if noise == "bag" else F.concat(F.lit("n"), F.col("node").cast("string"))
    return rows.withColumn("g", F.coalesce("g", rest))


def contingency(a: DataFrame, b: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """(keys, x, y, n) of two groupings (keys, node, g)."""
    k = keys if keys is not None else ["t"]
    return a.withColumnRenamed("g", "x").join(b.withColumnRenamed("g", "y"), [*k, "node"]).groupBy(*k, "x", "y").agg(F.count("*").alias("n"))


def entropy(counts: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, h) of rows (keys, n), natural log."""
    total = counts.groupBy(*keys).agg(F.sum("n").alias("all")) if keys else counts.agg(F.sum("n").alias("all"))
    rows = counts.join(total, keys) if keys else counts.crossJoin(F.broadcast(total))
    p = F.col("n") / F.col("all")
    return (rows.groupBy(*keys) if keys else rows).agg(F.sum(-p * F.ln(p)).alias("h"))


def mutual_information(joint: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, mi, hx, hy, nmi) of a joint count table (keys, x, y, n); nmi of two one-group sides is 1."""
    one = joint if keys else joint.withColumn("q_all", F.lit(0))
    k = keys or ["q_all"]
    side = lambda c, h: entropy(one.groupBy(*k, c).agg(F.sum("n").alias("n")), k).withColumnRenamed("h", h)
    both = entropy(one.select(*k, "n"), k)
    rows = both.join(side("x", "hx"), k).join(side("y", "hy"), k)
    mi = F.greatest(F.lit(0.0), F.col("hx") + F.col("hy") - F.col("h"))
    rows = rows.select(*k, mi.alias("mi"), "hx", "hy").withColumn("nmi", F.when(F.col("hx") + F.col("hy") < 1e-12, 1.0).otherwise(2 * F.col("mi") / (F.col("hx") + F.col("hy"))))
    return rows if keys else rows.drop("q_all")


def nmi(found: DataFrame, truth: DataFrame, noise: str = "singleton") -> DataFrame:
    """(t, nmi) of clusters(t, node, cluster_id) against truth(t, node, community)."""
    a = with_noise(found.select("t", "node", "cluster_id"), truth, noise)
    b = truth.select("t", "node", F.col("community").cast("string").alias("g"))
    return mutual_information(contingency(a, b), ["t"]).select("t", "nmi")


def pair_scores(joint: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, precision, recall, f1, rand_adjusted, purity) of a joint count table (keys, x, y, n)."""
    pairs = lambda c: (F.col(c) * (F.col(c) - 1) / 2)
    both = joint.groupBy(*keys).agg(F.sum(pairs("n")).alias("tp"), F.sum("n").alias("all"))
    side = lambda c, name: joint.groupBy(*keys, c).agg(F.sum("n").alias("m")).groupBy(*keys).agg(F.sum(pairs("m")).alias(name))
    pure = joint.groupBy(*keys, "x").agg(F.max("n").alias("m")).groupBy(*keys).agg(F.sum("m").alias("pure"))
    rows = both.join(side("x", "px"), keys).join(side("y", "py"), keys).join(pure, keys)
    expected = F.col("px") * F.col("py") / pairs("all")
    return rows.select(
        *keys,
        F.try_divide("tp", "px").alias("precision"),
        F.try_divide("tp", "py").alias("recall"),
        F.try_divide(2 * F.col("tp"), F.col("px") + F.col("py")).alias("f1"),
        F.try_divide(F.col("tp") - expected, (F.col("px") + F.col("py")) / 2 - expected).alias("rand_adjusted"),
        (F.col("pure") / F.col("all")).alias("purity"),
    )


def clustering_cost(found: DataFrame, unsmoothed: DataFrame, nodes: DataFrame, alpha: float) -> DataFrame:
    """(t, snapshot_cost, temporal_cost, cost): 1 - NMI to the unsmoothed clusters and to the clusters before."""
    now = with_noise(found.select("t", "node", "cluster_id"), nodes)
    own = with_noise(unsmoothed.select("t", "node", "cluster_id"), nodes)
    sc = mutual_information(contingency(now, own), ["t"]).select("t", (1 - F.col("nmi")).alias("snapshot_cost"))
    before = now.withColumn("t", (F.col("t") + 1).cast("int"))
    tc = mutual_information(contingency(now, before), ["t"]).select("t", (1 - F.col("nmi")).alias("temporal_cost"))
    return sc.join(tc, "t").withColumn("cost", alpha * F.col("snapshot_cost") + (1 - alpha) * F.col("temporal_cost"))


def cluster_counts(found: DataFrame) -> DataFrame:
    """(t, n_clusters)."""
    return found.groupBy("t").agg(F.count_distinct("cluster_id").alias("n_clusters"))
