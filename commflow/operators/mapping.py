"""One-to-one mapping of clusters by mutual information of their links."""

from __future__ import annotations

from itertools import permutations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.operators.components import components, ensure_checkpoint_folder


def unit_mi(cells: DataFrame, margins: DataFrame, total: DataFrame) -> DataFrame:
    """``cells`` with unit_mi: what each cell adds to the mutual information (natural log)."""
    side = lambda s, c, m: margins.where(F.col("side") == s).select("t", F.col("cluster_id").alias(c), F.col("links").alias(m))
    rows = cells.join(side("prev", "c_prev", "m_prev"), ["t", "c_prev"]).join(side("cur", "c_cur", "m_cur"), ["t", "c_cur"]).join(total.select("t", F.col("links").alias("all")), "t")
    value = F.col("links") / F.col("all") * F.ln(F.col("all") * F.col("links") / (F.col("m_prev") * F.col("m_cur")))
    return rows.where("links > 0").withColumn("unit_mi", value).drop("m_prev", "m_cur", "all")


def link_mi(units: DataFrame) -> DataFrame:
    """(t, mi) of the cells."""
    return units.groupBy("t").agg(F.sum("unit_mi").alias("mi"))


def purify(units: DataFrame, pairs: DataFrame) -> DataFrame:
    """Cells left when the rest of each mapped pair's row and column is emptied."""
    taken = pairs.select("t", "c_prev", "c_cur")
    kept = units.join(taken, ["t", "c_prev", "c_cur"], "left_semi")
    free = units.join(taken.select("t", "c_prev"), ["t", "c_prev"], "left_anti").join(taken.select("t", "c_cur"), ["t", "c_cur"], "left_anti")
    return kept.unionByName(free)


def greedy_pairs(units: DataFrame) -> DataFrame:
    """(t, c_prev, c_cur, unit_mi): what taking the largest cell again and again would choose.

    A cell that is the best of its row and of its column is chosen whatever the
    others do, so all such cells of all snapshots are taken in one round.
    """
    ensure_checkpoint_folder(units.sparkSession)
    left = units.select("t", "c_prev", "c_cur", "unit_mi").checkpoint()
    chosen = None
    order = [F.desc("unit_mi"), "c_prev", "c_cur"]
    while True:
        row = F.row_number().over(Window.partitionBy("t", "c_prev").orderBy(*order))
        col = F.row_number().over(Window.partitionBy("t", "c_cur").orderBy(*order))
        best = left.withColumns({"r": row, "c": col}).where("r = 1 AND c = 1").drop("r", "c").checkpoint()
        if best.isEmpty():
            return chosen if chosen is not None else left.limit(0)
        chosen = best if chosen is None else chosen.unionByName(best)
        left = left.join(best.select("t", "c_prev"), ["t", "c_prev"], "left_anti").join(best.select("t", "c_cur"), ["t", "c_cur"], "left_anti").checkpoint()


def greedy_map(units: DataFrame, zero_gain: str = "map") -> DataFrame:
    """(t, c_prev, c_cur, unit_mi, mi_gain, pick_order): mapped pairs of every step, in the order they are taken.

    A pair's gain is what emptying the cells still alive in its row and column
    adds. Pairs count up to the first that loses (or, with 'stop', gains nothing).
    """
    pairs = greedy_pairs(units)
    row = pairs.select("t", "c_prev", F.col("unit_mi").alias("row_mi"), F.col("c_cur").alias("row_cur"))
    col = pairs.select("t", "c_cur", F.col("unit_mi").alias("col_mi"), F.col("c_prev").alias("col_prev"))
    rank = lambda mi, a, b: F.struct(-F.col(mi), F.col(a), F.col(b))
    cells = units.select("t", "c_prev", "c_cur", "unit_mi").join(row, ["t", "c_prev"], "left").join(col, ["t", "c_cur"], "left")
    # a cell falls to the earlier of its row's and its column's pair
    by_row = F.col("row_mi").isNotNull() & (F.col("col_mi").isNull() | (rank("row_mi", "c_prev", "row_cur") <= rank("col_mi", "col_prev", "c_cur")))
    owner = F.when(by_row, F.struct(F.col("c_prev").alias("p"), F.col("row_cur").alias("q"))).when(F.col("col_mi").isNotNull(), F.struct(F.col("col_prev").alias("p"), F.col("c_cur").alias("q")))
    lost = cells.withColumn("o", owner).where("o IS NOT NULL AND NOT (c_prev = o.p AND c_cur = o.q)").groupBy("t", F.col("o.p").alias("c_prev"), F.col("o.q").alias("c_cur")).agg(F.sum("unit_mi").alias("lost"))
    rows = pairs.join(lost, ["t", "c_prev", "c_cur"], "left").withColumn("mi_gain", -F.coalesce("lost", F.lit(0.0))).drop("lost")
    order = Window.partitionBy("t").orderBy(F.desc("unit_mi"), "c_prev", "c_cur")
    bad = F.col("mi_gain") < -1e-12 if zero_gain == "map" else F.col("mi_gain") <= 1e-12
    rows = rows.withColumn("pick_order", F.row_number().over(order)).withColumn("stopped", F.max(bad.cast("int")).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return rows.where("stopped = 0").drop("stopped")


def greedy_skip(units: DataFrame, zero_gain: str = "map") -> DataFrame:
    """``greedy_map`` that leaves out a losing cell and goes on, where that one stops for the whole step.

    What is skipped changes what comes later, so cells are taken one by one; but
    groups of clusters that no cell ties do not matter to each other, and each
    such group is a task.
    """
    cells = units.select("t", "c_prev", "c_cur", "unit_mi")
    tie = cells.select("t", (2 * F.col("c_prev")).alias("u"), (2 * F.col("c_cur") + 1).alias("v"))
    group = components(tie, keys=("t",), a="u", b="v").select("t", (F.col("node") / 2).cast("long").alias("c_prev"), F.col("component").alias("g"), "node").where("node % 2 = 0").drop("node")

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        order = frame.sort_values(["unit_mi", "c_prev", "c_cur"], ascending=[False, True, True])
        rows = [(int(a), int(b), float(x)) for a, b, x in zip(order["c_prev"], order["c_cur"], order["unit_mi"], strict=True)]
        alive, taken, out = {(a, b): x for a, b, x in rows}, (set(), set()), []
        for a, b, x in rows:
            if a in taken[0] or b in taken[1]:
                continue
            lost = [(p, q) for p, q in alive if (p == a) != (q == b)]
            gain = -sum(alive[c] for c in lost)
            if gain < -1e-12 if zero_gain == "map" else gain <= 1e-12:
                continue
            for c in lost:
                del alive[c]
            taken[0].add(a), taken[1].add(b)
            out.append((int(frame["t"].iloc[0]), a, b, x, gain))
        return pd.DataFrame(out, columns=["t", "c_prev", "c_cur", "unit_mi", "mi_gain"])

    return cells.join(group, ["t", "c_prev"]).groupBy("t", "g").applyInPandas(one, "t int, c_prev long, c_cur long, unit_mi double, mi_gain double")


def optimal_map(units: DataFrame, most: int = 8) -> DataFrame:
    """(t, mi): the largest mutual information any set of mappings reaches; for at most 8 clusters a side."""

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        u = {(a, b): x for a, b, x in zip(frame["c_prev"], frame["c_cur"], frame["unit_mi"], strict=True)}
        rows, cols = sorted({a for a, _ in u}), sorted({b for _, b in u})
        if max(len(rows), len(cols)) > most:
            raise ValueError(f"more than {most} clusters")
        best = -1e9
        for to in permutations([*cols, *[None] * len(rows)], len(rows)):
            pairs = {(a, b) for a, b in zip(rows, to, strict=True) if (a, b) in u}
            used = {a for a, _ in pairs}, {b for _, b in pairs}
            best = max(best, sum(x for (a, b), x in u.items() if (a, b) in pairs or (a not in used[0] and b not in used[1])))
        return pd.DataFrame({"t": [int(frame["t"].iloc[0])], "mi": [best]})

    return units.select("t", "c_prev", "c_cur", "unit_mi").groupBy("t").applyInPandas(one, "t int, mi double")


def match_by_jaccard(clusters: DataFrame) -> DataFrame:
    """(t, c_prev, c_cur, jaccard): greedy one-to-one matching of clusters by their members."""
    sizes = clusters.groupBy("t", "cluster_id").agg(F.count("*").alias("n"))
    later = clusters.select((F.col("t") + 1).cast("int").alias("t"), "node", F.col("cluster_id").alias("c_prev"))
    both = later.join(clusters.select("t", "node", F.col("cluster_id").alias("c_cur")), ["t", "node"]).groupBy("t", "c_prev", "c_cur").agg(F.count("*").alias("k"))
    both = both.join(sizes.select((F.col("t") + 1).cast("int").alias("t"), F.col("cluster_id").alias("c_prev"), F.col("n").alias("n1")), ["t", "c_prev"]).join(sizes.select("t", F.col("cluster_id").alias("c_cur"), F.col("n").alias("n2")), ["t", "c_cur"])
    return greedy_pairs(both.withColumn("unit_mi", F.col("k") / (F.col("n1") + F.col("n2") - F.col("k")))).withColumnRenamed("unit_mi", "jaccard")
