"""Closed neighbourhoods and the similarity of the two ends of an edge."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MEASURES = {
    "cosine": lambda c, a, b: c / F.sqrt(a * b),
    "jaccard": lambda c, a, b: c / (a + b - c),
    "overlap": lambda c, a, b: c / F.least(a, b),
}


def both_ways(edges: DataFrame) -> DataFrame:
    """(t, node, nbr) in both directions."""
    return edges.select("t", F.col("src").alias("node"), F.col("dst").alias("nbr")).unionByName(edges.select("t", F.col("dst").alias("node"), F.col("src").alias("nbr")))


def adjacency(edges: DataFrame) -> DataFrame:
    """Closed neighbourhoods: (t, node, nbr), every node its own neighbour as well."""
    own = edges.select("t", F.explode(F.array("src", "dst")).alias("node")).distinct()
    return both_ways(edges).unionByName(own.withColumn("nbr", F.col("node")))


def degrees(edges: DataFrame) -> DataFrame:
    """(t, node, degree): size of the closed neighbourhood, from the edges alone."""
    return edges.select("t", F.explode(F.array("src", "dst")).alias("node")).groupBy("t", "node").agg((F.count("*") + 1).alias("degree"))


def triangles(edges: DataFrame, deg: DataFrame) -> DataFrame:
    """(t, src, dst, n): triangles over each edge that has one.

    Edges run from the smaller degree to the larger, which bounds the pairs of
    edges that leave one node by the square root of all edges.
    """
    d = lambda end: deg.select("t", F.col("node").alias(end), F.col("degree").alias(f"d_{end}"))
    sized = edges.select("t", "src", "dst").join(d("src"), ["t", "src"]).join(d("dst"), ["t", "dst"])
    first = F.struct("d_src", "src") < F.struct("d_dst", "dst")
    out = sized.select("t", F.when(first, F.col("src")).otherwise(F.col("dst")).alias("low"), F.when(first, F.col("dst")).otherwise(F.col("src")).alias("high"))
    wedges = out.withColumnRenamed("high", "x").join(out.withColumnRenamed("high", "y"), ["t", "low"]).where("x < y")
    closed = wedges.join(edges.select("t", F.col("src").alias("x"), F.col("dst").alias("y")), ["t", "x", "y"])
    side = lambda a, b: F.struct(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"))
    each = closed.select("t", F.explode(F.array(side("x", "y"), side("low", "x"), side("low", "y"))).alias("e"))
    return each.groupBy("t", "e.src", "e.dst").agg(F.count("*").alias("n"))


def structural_similarity(edges: DataFrame, measure: str = "cosine") -> DataFrame:
    """(t, src, dst, common, deg_src, deg_dst, sigma_raw) of every edge.

    The ends of an edge share each other and the third corners of its triangles.
    """
    deg = degrees(edges)
    end = lambda e: deg.select("t", F.col("node").alias(e), F.col("degree").alias(f"deg_{e}"))
    rows = edges.select("t", "src", "dst").join(triangles(edges, deg), ["t", "src", "dst"], "left").join(end("src"), ["t", "src"]).join(end("dst"), ["t", "dst"])
    common: Column = F.coalesce("n", F.lit(0)) + 2
    return rows.select("t", "src", "dst", common.alias("common"), "deg_src", "deg_dst", MEASURES[measure](common, F.col("deg_src"), F.col("deg_dst")).alias("sigma_raw"))


def weighted_similarity(edges: DataFrame) -> DataFrame:
    """Cosine of weighted closed neighbourhoods, each node with its largest weight for itself."""
    w = both_ways(edges.select("t", "src", "dst")).join(edges.select("t", F.col("src").alias("node"), F.col("dst").alias("nbr"), "weight").unionByName(edges.select("t", F.col("dst").alias("node"), F.col("src").alias("nbr"), "weight")), ["t", "node", "nbr"])
    rows = w.unionByName(w.groupBy("t", "node").agg(F.max("weight").alias("weight")).select("t", "node", F.col("node").alias("nbr"), "weight"))
    norm = rows.groupBy("t", "node").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm"))
    a = rows.select("t", F.col("node").alias("src"), "nbr", F.col("weight").alias("wa"))
    b = rows.select("t", F.col("node").alias("dst"), "nbr", F.col("weight").alias("wb"))
    dot = edges.select("t", "src", "dst").join(a, ["t", "src"]).join(b, ["t", "dst", "nbr"]).groupBy("t", "src", "dst").agg(F.sum(F.col("wa") * F.col("wb")).alias("dot"))
    n = lambda e: norm.select("t", F.col("node").alias(e), F.col("norm").alias(f"n_{e}"))
    return dot.join(n("src"), ["t", "src"]).join(n("dst"), ["t", "dst"]).select("t", "src", "dst", (F.col("dot") / (F.col("n_src") * F.col("n_dst"))).alias("sigma_raw"))
