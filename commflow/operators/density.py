"""Density clusters of all snapshots at once."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.operators.components import components
from commflow.operators.similarity import both_ways


def _limit(smooth: DataFrame, eps: float | DataFrame) -> DataFrame:
    """Edges at or above the threshold of their snapshot."""
    if isinstance(eps, DataFrame):
        return smooth.join(F.broadcast(eps.select("t", "eps")), "t").where("sigma_s >= eps")  # one row a snapshot
    return smooth.where(F.col("sigma_s") >= eps)


def core_nodes(smooth: DataFrame, eps: float | DataFrame, mu: int) -> DataFrame:
    """(t, node, n_near): nodes with at least mu near neighbours, themselves among them."""
    near = _limit(smooth, eps)
    return both_ways(near).groupBy("t", "node").agg((F.count("*") + 1).alias("n_near")).where(F.col("n_near") >= mu)


def direct_reach(smooth: DataFrame, eps: float | DataFrame, mu: int) -> DataFrame:
    """(t, core, node): who is reached from which core in one step, the core itself left out."""
    near = both_ways(_limit(smooth, eps))
    return near.join(core_nodes(smooth, eps, mu).select("t", "node"), ["t", "node"], "left_semi").select("t", F.col("node").alias("core"), F.col("nbr").alias("node"))


def density_clusters(smooth: DataFrame, eps: float | DataFrame, mu: int = 2, overlap: bool = False) -> DataFrame:
    """(t, cluster_id, node, role); a cluster is named by its smallest core.

    A border node goes to the core it is most similar to (ties: smaller
    cluster), or with ``overlap`` to all clusters that reach it. With mu = 2
    every node of a near edge is a core and clusters are components.
    """
    near = _limit(smooth, eps).select("t", "src", "dst", "sigma_s")
    if mu <= 2:
        found = components(near.select("t", "src", "dst"), ("t",))
        return found.select("t", F.col("component").alias("cluster_id"), "node", F.lit("core").alias("role"))
    cores = core_nodes(smooth, eps, mu).select("t", "node")
    is_core = lambda e: cores.select("t", F.col("node").alias(e))
    tied = near.join(is_core("src"), ["t", "src"], "left_semi").join(is_core("dst"), ["t", "dst"], "left_semi")
    found = components(tied.select("t", "src", "dst"), ("t",))
    named = cores.join(found, ["t", "node"], "left").select("t", F.coalesce("component", "node").alias("cluster_id"), "node")
    sides = both_ways(near).join(near.select("t", F.col("src").alias("node"), F.col("dst").alias("nbr"), "sigma_s").unionByName(near.select("t", F.col("dst").alias("node"), F.col("src").alias("nbr"), "sigma_s")), ["t", "node", "nbr"])
    border = sides.join(named, ["t", "node"]).select("t", "cluster_id", F.col("nbr").alias("node"), "sigma_s").join(cores, ["t", "node"], "left_anti")
    if overlap:
        border = border.select("t", "cluster_id", "node").distinct()
    else:
        best = Window.partitionBy("t", "node").orderBy(F.desc("sigma_s"), "cluster_id")
        border = border.withColumn("r", F.row_number().over(best)).where("r = 1").select("t", "cluster_id", "node")
    return named.withColumn("role", F.lit("core")).unionByName(border.withColumn("role", F.lit("border")))


def reachable_from(smooth: DataFrame, eps: float | DataFrame, mu: int, start: DataFrame) -> DataFrame:
    """(t, start, node): what density reaches from given nodes (t, start), themselves included; only cores lead on."""
    steps = direct_reach(smooth, eps, mu).select("t", F.col("core").alias("node"), F.col("node").alias("next")).checkpoint()
    seen = start.select("t", "start", F.col("start").alias("node")).checkpoint()
    front = seen
    while True:
        new = front.join(steps, ["t", "node"]).select("t", "start", F.col("next").alias("node")).distinct().join(seen, ["t", "start", "node"], "left_anti").checkpoint()
        if new.isEmpty():
            return seen
        seen, front = seen.unionByName(new).checkpoint(), new


def noise_nodes(nodes: DataFrame, clusters: DataFrame) -> DataFrame:
    """(t, node) in no cluster."""
    return nodes.select("t", "node").join(clusters.select("t", "node"), ["t", "node"], "left_anti")


def noise_roles(nodes: DataFrame, clusters: DataFrame, edges: DataFrame) -> DataFrame:
    """Noise as hub (edges to two clusters or more) or outlier."""
    noise = noise_nodes(nodes, clusters)
    touched = both_ways(edges).join(clusters.select("t", F.col("node").alias("nbr"), "cluster_id"), ["t", "nbr"]).groupBy("t", "node").agg(F.count_distinct("cluster_id").alias("n_clusters"))
    rows = noise.join(touched, ["t", "node"], "left").withColumn("n_clusters", F.coalesce("n_clusters", F.lit(0)))
    return rows.withColumn("role", F.when(F.col("n_clusters") >= 2, "hub").otherwise("outlier"))
