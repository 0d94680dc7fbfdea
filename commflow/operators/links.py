"""Links between adjacent snapshots, and how many run between clusters.

A row of snapshot t speaks of the step from t-1 to t.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from commflow.operators.similarity import adjacency, both_ways

LINK_BUDGET = 10**10


def _later(df: DataFrame) -> DataFrame:
    return df.withColumn("t", (F.col("t") + 1).cast("int"))


def common_edges(edges: DataFrame) -> DataFrame:
    """(t, src, dst): edges of t that are edges of t-1 too."""
    e = edges.select("t", "src", "dst")
    return e.join(_later(e), ["t", "src", "dst"])


def common_nodes(nodes: DataFrame) -> DataFrame:
    """(t, node) that were there at t-1."""
    n = nodes.select("t", "node")
    return n.join(_later(n), ["t", "node"])


def links(edges: DataFrame, nodes: DataFrame, rule: str = "edge", budget: int = LINK_BUDGET, score: str = "one") -> DataFrame:
    """(t, v, w, score): v of t-1 and w of t. The rule is identity, edge or neighbour.

    The neighbour rule's score is the number of common neighbours. With score
    'count' the edge rule adds to a node's link with itself its common edges.
    """
    same = common_nodes(nodes).select("t", F.col("node").alias("v"), F.col("node").alias("w"), F.lit(1).cast("long").alias("score"))
    if rule == "identity":
        return same
    if rule == "edge":
        tied = both_ways(common_edges(edges)).select("t", F.col("node").alias("v"), F.col("nbr").alias("w"), F.lit(1).cast("long").alias("score"))
        if score == "count":
            own = tied.groupBy("t", "v").agg(F.count("*").alias("more"))
            same = same.join(own, ["t", "v"], "left").select("t", "v", "w", (F.col("score") + F.coalesce("more", F.lit(0))).alias("score"))
        return same.unionByName(tied)
    adj = adjacency(edges)
    before = _later(adj.select("t", F.col("node").alias("v"), F.col("nbr").alias("x")))
    now = adj.select("t", F.col("node").alias("w"), F.col("nbr").alias("x"))
    size = before.groupBy("t", "x").count().join(now.groupBy("t", "x").agg(F.count("*").alias("m")), ["t", "x"]).agg(F.sum(F.col("count") * F.col("m"))).first()[0]
    if (size or 0) > budget:
        raise ValueError(f"the neighbour rule would make up to {size} links; the budget is {budget}")
    return before.join(now, ["t", "x"]).groupBy("t", "v", "w").agg(F.count("*").alias("score"))


def _sides(clusters: DataFrame) -> tuple[DataFrame, DataFrame]:
    c = clusters.select("t", "node", "cluster_id")
    return _later(c).withColumnRenamed("cluster_id", "c_prev"), c.withColumnRenamed("cluster_id", "c_cur")


def link_cells(clusters: DataFrame, edges: DataFrame, mode: str = "lemma") -> DataFrame:
    """(t, c_prev, c_cur, n_node, n_edge, links) of cluster pairs with links.

    In mode lemma a common edge counts where both its ends are in both clusters,
    twice; in mode enumerate every single link counts (n_edge is then half links).
    """
    before, now = _sides(clusters)
    nodes = before.join(now, ["t", "node"]).groupBy("t", "c_prev", "c_cur").agg(F.count("*").alias("n_node"))
    e = common_edges(edges)
    at = lambda side, end, name: side.select("t", F.col("node").alias(end), F.col(side.columns[-1]).alias(name))
    if mode == "lemma":
        inner = e.join(at(before, "src", "c_prev"), ["t", "src"]).join(at(before, "dst", "p2"), ["t", "dst"]).where("c_prev = p2")
        inner = inner.join(at(now, "src", "c_cur"), ["t", "src"]).join(at(now, "dst", "q2"), ["t", "dst"]).where("c_cur = q2")
        tied = inner.groupBy("t", "c_prev", "c_cur").agg(F.count("*").alias("n_edge"))
        total = F.col("n_node") + 2 * F.col("n_edge")
    else:
        one = both_ways(e).join(at(before, "node", "c_prev"), ["t", "node"]).join(at(now, "nbr", "c_cur"), ["t", "nbr"])
        tied = one.groupBy("t", "c_prev", "c_cur").agg((F.count("*") / 2).alias("n_edge"))
        total = (F.col("n_node") + 2 * F.col("n_edge")).cast("long")
    rows = nodes.join(tied, ["t", "c_prev", "c_cur"], "full" if mode != "lemma" else "left").withColumns({"n_node": F.coalesce("n_node", F.lit(0)), "n_edge": F.coalesce("n_edge", F.lit(0))})
    return rows.withColumn("links", total)


def link_margins(clusters: DataFrame, edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(t, side, cluster_id, links): links from each old cluster to the whole new snapshot ('prev'), and the other way ('cur')."""
    before, now = _sides(clusters)
    n, e = common_nodes(nodes), common_edges(edges)
    parts = []
    for side, table in (("prev", before), ("cur", now)):
        c = table.select("t", "node", F.col(table.columns[-1]).alias("cluster_id"))
        at = lambda end, name, c=c: c.select("t", F.col("node").alias(end), F.col("cluster_id").alias(name))
        single = n.join(c, ["t", "node"]).groupBy("t", "cluster_id").agg(F.count("*").alias("k"))
        double = e.join(at("src", "cluster_id"), ["t", "src"]).join(at("dst", "other"), ["t", "dst"]).where("cluster_id = other").groupBy("t", "cluster_id").agg((2 * F.count("*")).alias("k"))
        # a cluster without a common node is still a cluster, with margin 0
        none = c.join(n.select("t").distinct(), "t", "left_semi").select("t", "cluster_id").distinct().withColumn("k", F.lit(0).cast("long"))
        parts.append(single.unionByName(double).unionByName(none).groupBy("t", "cluster_id").agg(F.sum("k").alias("links")).select("t", F.lit(side).alias("side"), "cluster_id", "links"))
    return parts[0].unionByName(parts[1])


def link_total(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(t, links): all links between t-1 and t."""
    n = common_nodes(nodes).groupBy("t").agg(F.count("*").alias("k"))
    e = common_edges(edges).groupBy("t").agg((2 * F.count("*")).alias("k"))
    return n.unionByName(e).groupBy("t").agg(F.sum("k").alias("links"))


def link_bounds(cells: DataFrame, margins: DataFrame, total: DataFrame) -> DataFrame:
    """(t, cells, prev, cur, total, holds): cells never exceed either margin, margins never exceed the total."""
    by = margins.groupBy("t").agg(F.coalesce(F.sum(F.when(F.col("side") == "prev", F.col("links"))), F.lit(0)).alias("prev"), F.coalesce(F.sum(F.when(F.col("side") == "cur", F.col("links"))), F.lit(0)).alias("cur"))
    rows = total.select("t", F.col("links").alias("total")).join(cells.groupBy("t").agg(F.sum("links").alias("cells")), "t", "left").join(by, "t", "left").na.fill(0)
    return rows.select("t", "cells", "prev", "cur", "total", ((F.col("cells") <= F.least("prev", "cur")) & (F.greatest("prev", "cur") <= F.col("total"))).alias("holds"))


def cluster_density(clusters: DataFrame, edges: DataFrame) -> DataFrame:
    """(t, cluster_id, n_nodes, n_edges, density); null for one node."""
    at = lambda e, c: clusters.select("t", F.col("node").alias(e), F.col("cluster_id").alias(c))
    inside = edges.select("t", "src", "dst").join(at("src", "cluster_id"), ["t", "src"]).join(at("dst", "c2"), ["t", "dst"]).where("cluster_id = c2").groupBy("t", "cluster_id").agg(F.count("*").alias("n_edges"))
    sizes = clusters.groupBy("t", "cluster_id").agg(F.count("*").alias("n_nodes"))
    rows = sizes.join(inside, ["t", "cluster_id"], "left").withColumn("n_edges", F.coalesce("n_edges", F.lit(0)))
    return rows.withColumn("density", F.when(F.col("n_nodes") > 1, 2 * F.col("n_edges") / (F.col("n_nodes") * (F.col("n_nodes") - 1))))


def link_density(cells: DataFrame, clusters: DataFrame) -> DataFrame:
    """``cells`` with density: links over the product of the clusters' sizes."""
    sizes = clusters.groupBy("t", "cluster_id").agg(F.count("*").alias("n"))
    before = _later(sizes.select("t", F.col("cluster_id").alias("c_prev"), F.col("n").alias("n_prev")))
    now = sizes.select("t", F.col("cluster_id").alias("c_cur"), F.col("n").alias("n_cur"))
    return cells.join(before, ["t", "c_prev"]).join(now, ["t", "c_cur"]).withColumn("density", F.col("links") / (F.col("n_prev") * F.col("n_cur")))
