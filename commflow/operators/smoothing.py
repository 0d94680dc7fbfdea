"""Smoothing over time, put into the similarities before clustering.

The stored value of a pair blends its similarity now with its stored value at
the snapshot before. Runs of snapshots in which a pair is an edge are folded at
once for all snapshots; only what a run starts from depends on the threshold.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

GAP = 0.01


def blend(now: Column, before: Column, alpha: float) -> Column:
    """The smoothed value: squared distances to both, weighted alpha and 1 - alpha, are least there."""
    return F.lit(alpha) * (now - before) + before


def l1_smooth(now: Column, before: Column, alpha: float) -> Column:
    """The value at which weighted absolute distances are least: one end, the middle at a tie."""
    if alpha == 0.5:
        return (now + before) / 2
    return now if alpha > 0.5 else before


def pair_cost(now: Column, before: Column, chosen: Column, alpha: float, norm: str = "abs") -> Column:
    """What a chosen distance costs against the present and the past."""
    far = (lambda a, b: F.abs(a - b)) if norm == "abs" else (lambda a, b: (a - b) * (a - b))
    return alpha * far(now, chosen) + (1 - alpha) * far(before, chosen)


def classified(sim: DataFrame, nodes: DataFrame) -> DataFrame:
    """``sim`` with run (its first snapshot) and kind: first, carried, new_edge or attached."""
    by_pair = Window.partitionBy("src", "dst").orderBy("t")
    before = F.lag("t").over(by_pair)
    rows = sim.withColumn("begins", (before.isNull() | (before != F.col("t") - 1)).cast("int"))
    rows = rows.withColumn("run", F.sum("begins").over(by_pair.rowsBetween(Window.unboundedPreceding, 0)))
    earlier = nodes.select((F.col("t") + 1).alias("t"), "node")
    was = lambda e: earlier.select("t", F.col("node").alias(e), F.lit(1).alias(f"was_{e}"))
    rows = rows.join(was("src"), ["t", "src"], "left").join(was("dst"), ["t", "dst"], "left")
    start = nodes.agg(F.min("t").alias("t0"))
    kind = (
        F.when(F.col("t") == F.col("t0"), "first")
        .when(F.col("begins") == 0, "carried")
        .when(F.col("was_src").isNotNull() & F.col("was_dst").isNotNull(), "new_edge")
        .otherwise("attached")
    )
    return rows.crossJoin(F.broadcast(start)).withColumn("kind", kind).drop("was_src", "was_dst", "t0", "begins")  # one row


def runs(sim: DataFrame, nodes: DataFrame) -> DataFrame:
    """``classified`` with so_far (the run's similarities up to now), origin (its first kind) and t_base (its first snapshot): all that does not depend on the weight."""
    along = Window.partitionBy("src", "dst", "run").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    return classified(sim, nodes).withColumn("so_far", F.collect_list("sigma_raw").over(along)).withColumn("origin", F.first("kind").over(along)).withColumn("t_base", F.first("t").over(along))


def folded(rows: DataFrame, alpha: float, prior: str = "near", smoother: str = "blend") -> DataFrame:
    """``runs`` with const and coef."""
    if smoother == "blend":
        fold = lambda base, values: F.aggregate(values, base, lambda a, x: blend(x, a, alpha))
    else:
        fold = lambda base, values: F.aggregate(values, base, lambda a, x: l1_smooth(x, a, alpha))
    values = F.col("so_far")
    const = F.when(F.col("origin") == "first", fold(values[0], F.slice(values, F.lit(2), F.size(values)))).otherwise(fold(F.lit(0.0), values))
    coef = F.when(F.col("origin") == "attached", F.pow(F.lit(1.0 - alpha), F.size(values))).otherwise(F.lit(0.0))
    if smoother != "blend":  # the starting value stays, halves, or goes at once
        coef = coef if alpha == 0.5 else F.when(F.col("origin") == "attached", F.lit(1.0 if alpha < 0.5 else 0.0)).otherwise(F.lit(0.0))
    if prior == "zero":
        coef = F.lit(0.0)
    return rows.withColumn("const", const).withColumn("coef", coef)


def smooth_similarity(sim: DataFrame, nodes: DataFrame, alpha: float, eps: float | DataFrame, gap: float = GAP, prior: str = "near", smoother: str = "blend") -> DataFrame:
    """(t, src, dst, kind, sigma_raw, const, coef, sigma_s): const + coef * (threshold at the run's start - gap) is stored.

    ``eps`` is one threshold for all snapshots or a table (t, eps). ``prior`` is
    what an attached pair starts from: just below the threshold, or 'zero'.
    """
    rows = folded(runs(sim, nodes), alpha, prior, smoother)
    if isinstance(eps, DataFrame):
        rows = rows.join(F.broadcast(eps.select(F.col("t").alias("t_base"), F.col("eps").alias("eps_base"))), "t_base", "left")  # one row a snapshot
    else:
        rows = rows.withColumn("eps_base", F.lit(float(eps)))
    stored = F.col("const") + F.when(F.col("coef") == 0, 0.0).otherwise(F.col("coef") * (F.col("eps_base") - gap))
    return rows.select("t", "src", "dst", "kind", "sigma_raw", "const", "coef", F.round(stored, 9).alias("sigma_s"))


def carried_pairs(sim: DataFrame, nodes: DataFrame) -> DataFrame:
    """``sim`` with, besides, each pair that was an edge before, for as long as both its nodes stay without a break: raw similarity 0."""
    have = sim.select("t", "src", "dst", "sigma_raw")
    along = Window.partitionBy("node").orderBy("t")
    stays = nodes.select("t", "node").distinct().withColumn("island", F.col("t") - F.row_number().over(along))
    stays = stays.withColumn("until", F.max("t").over(Window.partitionBy("node", "island")))
    at = lambda e: stays.select("t", F.col("node").alias(e), F.col("until").alias(f"until_{e}"))
    rows = have.join(at("src"), ["t", "src"]).join(at("dst"), ["t", "dst"]).withColumn("until", F.least("until_src", "until_dst")).where("until > t")
    gone = rows.select("src", "dst", F.explode(F.sequence(F.col("t") + 1, F.col("until"))).alias("t")).withColumn("t", F.col("t").cast("int")).distinct().join(have, ["t", "src", "dst"], "left_anti")
    return have.unionByName(gone.select("t", "src", "dst", F.lit(0.0).alias("sigma_raw")))


def pair_cases(sim: DataFrame, eps: float, value: str = "sigma_raw") -> DataFrame:
    """(t, src, dst, was_near, is_near, case_no) of pairs that are edges at t-1 or t: 1 near-near, 2 far-near, 3 near-far, 4 far-far."""
    now = sim.select("t", "src", "dst", (F.round(value, 9) >= eps).alias("is_near"))
    before = sim.select((F.col("t") + 1).alias("t"), "src", "dst", (F.round(value, 9) >= eps).alias("was_near"))
    last = sim.agg(F.max("t").alias("last"), F.min("t").alias("first"))
    rows = now.join(before, ["t", "src", "dst"], "full").crossJoin(F.broadcast(last)).where("t <= last AND t > first")
    rows = rows.select("t", "src", "dst", F.coalesce("was_near", F.lit(False)).alias("was_near"), F.coalesce("is_near", F.lit(False)).alias("is_near"))
    case = F.when(F.col("was_near") & F.col("is_near"), 1).when(F.col("is_near"), 2).when(F.col("was_near"), 3).otherwise(4)
    return rows.withColumn("case_no", case)
