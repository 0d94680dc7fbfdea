"""Stages of communities from step to step, and communities as chains of clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.operators.components import ensure_checkpoint_folder


def _ends(clusters: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Clusters before and after each step; steps run between snapshots that have neighbours in time."""
    c = clusters.select("t", "cluster_id").distinct()
    span = c.agg(F.min("t").alias("t0"), F.max("t").alias("t1"))
    before = c.select((F.col("t") + 1).cast("int").alias("t"), F.col("cluster_id").alias("c_prev")).crossJoin(F.broadcast(span)).where("t <= t1").drop("t0", "t1")  # one row
    now = c.select("t", F.col("cluster_id").alias("c_cur")).crossJoin(F.broadcast(span)).where("t > t0").drop("t0", "t1")
    return before, now


def stages(mapping: DataFrame, clusters: DataFrame) -> DataFrame:
    """(t, c_prev, c_cur, stage): evolving, dissolving or forming."""
    before, now = _ends(clusters)
    pairs = mapping.select("t", "c_prev", "c_cur")
    none = F.lit(None).cast("long")
    gone = before.join(pairs, ["t", "c_prev"], "left_anti").select("t", "c_prev", none.alias("c_cur"), F.lit("dissolving").alias("stage"))
    new = now.join(pairs, ["t", "c_cur"], "left_anti").select("t", none.alias("c_prev"), "c_cur", F.lit("forming").alias("stage"))
    return pairs.withColumn("stage", F.lit("evolving")).unionByName(gone).unionByName(new)


def substages(mapping: DataFrame, clusters: DataFrame) -> DataFrame:
    """Mapped pairs as stable, growing, shrinking or drifting by their members."""
    c = clusters.select("t", "node", "cluster_id")
    later = c.select((F.col("t") + 1).cast("int").alias("t"), "node", F.col("cluster_id").alias("c_prev"))
    both = later.join(c.withColumnRenamed("cluster_id", "c_cur"), ["t", "node"]).groupBy("t", "c_prev", "c_cur").agg(F.count("*").alias("n_both"))
    size = c.groupBy("t", "cluster_id").agg(F.count("*").alias("n"))
    rows = mapping.select("t", "c_prev", "c_cur").join(both, ["t", "c_prev", "c_cur"], "left")
    rows = rows.join(size.select((F.col("t") + 1).cast("int").alias("t"), F.col("cluster_id").alias("c_prev"), F.col("n").alias("n_prev")), ["t", "c_prev"])
    rows = rows.join(size.select("t", F.col("cluster_id").alias("c_cur"), F.col("n").alias("n_cur")), ["t", "c_cur"])
    same = F.coalesce("n_both", F.lit(0))
    kind = (
        F.when((same == F.col("n_prev")) & (same == F.col("n_cur")), "stable")
        .when(same == F.col("n_prev"), "growing")
        .when(same == F.col("n_cur"), "shrinking")
        .otherwise("drifting")
    )
    return rows.select("t", "c_prev", "c_cur", kind.alias("substage"))


def threshold_pairs(densities: DataFrame, delta: float) -> DataFrame:
    """Cluster pairs whose link density exceeds a fixed threshold."""
    return densities.where(F.round("density", 9) > delta).select("t", "c_prev", "c_cur", "density")


def split_merge(densities: DataFrame, delta: float) -> DataFrame:
    """(t, cluster_id, event): clusters with two dense counterparts or more."""
    dense = threshold_pairs(densities, delta)
    split = dense.groupBy("t", F.col("c_prev").alias("cluster_id")).agg(F.count("*").alias("n")).where("n > 1").withColumn("event", F.lit("split"))
    merge = dense.groupBy("t", F.col("c_cur").alias("cluster_id")).agg(F.count("*").alias("n")).where("n > 1").withColumn("event", F.lit("merge"))
    return split.unionByName(merge)


def communities(mapping: DataFrame, clusters: DataFrame) -> DataFrame:
    """(community_id, t, cluster_id, step): every cluster in its chain, named by the chain's first time and cluster.

    Chains are found by doubling: each round every cluster looks twice as far back.
    """
    ensure_checkpoint_folder(clusters.sparkSession)
    all_c = clusters.select("t", "cluster_id").distinct()
    up = mapping.select("t", F.col("c_cur").alias("cluster_id"), (F.col("t") - 1).cast("int").alias("t0"), F.col("c_prev").alias("c0"))
    now = all_c.join(up, ["t", "cluster_id"], "left").select("t", "cluster_id", F.coalesce("t0", "t").alias("t0"), F.coalesce("c0", "cluster_id").alias("c0")).checkpoint()
    while True:
        far = now.select(F.col("t").alias("t0"), F.col("cluster_id").alias("c0"), F.col("t0").alias("t1"), F.col("c0").alias("c1"))
        nxt = now.join(far, ["t0", "c0"]).select("t", "cluster_id", F.col("t1").alias("t0"), F.col("c1").alias("c0"), ((F.col("t0") != F.col("t1"))).alias("moved")).checkpoint()
        now = nxt.drop("moved")
        if nxt.where("moved").isEmpty():
            break
    return now.select(F.concat_ws(":", "t0", "c0").alias("community_id"), "t", "cluster_id", (F.col("t") - F.col("t0")).alias("step"))


def lifetime_stats(found: DataFrame, min_length: int = 1) -> DataFrame:
    """(n_communities, mean_length)."""
    each = found.groupBy("community_id").agg(F.count("*").alias("length")).where(F.col("length") >= min_length)
    return each.agg(F.count("*").alias("n_communities"), F.avg("length").alias("mean_length"))


def chain_signature(found: DataFrame, clusters: DataFrame) -> DataFrame:
    """(community_id, length, signature): sizes of a community's cross-sections in order of time."""
    size = clusters.groupBy("t", "cluster_id").agg(F.count("*").alias("n"))
    rows = found.join(size, ["t", "cluster_id"])
    sizes = F.array_sort(F.collect_list(F.struct("t", "n")))
    return rows.groupBy("community_id").agg(F.count("*").alias("length"), F.concat_ws(",", F.transform(sizes, lambda s: s["n"].cast("string"))).alias("signature"))


def chain_quality(found: DataFrame, densities: DataFrame, cells: DataFrame) -> DataFrame:
    """(community_id, length, min_density, mean_density, min_links, mean_links, is_clique_chain)."""
    order = Window.partitionBy("community_id").orderBy("t")
    rows = found.join(densities.select("t", "cluster_id", "density"), ["t", "cluster_id"]).withColumn("c_prev", F.lag("cluster_id").over(order)).withColumnRenamed("cluster_id", "c_cur")
    rows = rows.join(cells.select("t", "c_prev", "c_cur", F.col("density").alias("link")), ["t", "c_prev", "c_cur"], "left")
    out = rows.groupBy("community_id").agg(F.count("*").alias("length"), F.min("density").alias("min_density"), F.avg("density").alias("mean_density"), F.min("link").alias("min_links"), F.avg("link").alias("mean_links"))
    return out.withColumn("is_clique_chain", (F.coalesce("min_density", F.lit(1.0)) == 1) & (F.coalesce("min_links", F.lit(1.0)) == 1))
