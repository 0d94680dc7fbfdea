"""Methods to compare with."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CLUSTERS = "t int, cluster_id long, node long, role string"


def soft_factor(edges: DataFrame, k: int, alpha: float = 0.8, iterations: int = 600, seed: int = 1, tolerance: float = 1e-7) -> DataFrame:
    """Clusters of the fixed-count soft-factor method: (t, cluster_id, node, role), and k groups at every t.

    Each snapshot's adjacency is fitted by a sum over groups of node times node
    memberships; updates are multiplicative and lower the divergence from the
    network (weight alpha) and from the snapshot before (1 - alpha), until none
    moves a membership by ``tolerance`` or ``iterations`` are done. Only edges are
    visited, so a round costs edges times k. A run is sequential in t, as the
    method is: one task, which holds a snapshot's edges and memberships. The
    number of groups is fixed by the method, also where the network has more.
    """

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        rng, before, out = np.random.default_rng(seed), {}, []
        for t, part in frame.sort_values(["t", "src", "dst"]).groupby("t"):
            nodes, ends = np.unique(np.concatenate([part["src"], part["dst"]]), return_inverse=True)
            n = len(nodes)
            a, b, own = ends[: len(part)], ends[len(part) :], np.arange(n)
            a, b = np.concatenate([a, b, own]), np.concatenate([b, a, own])
            w = 1 / len(a)
            past = np.array([before.get(v, np.full(k, 1 / (k * n))) for v in nodes])
            past /= past.sum()
            x = (past if before else rng.random((n, k))) + 1e-3 * rng.random((n, k)) / (n * k)
            x /= x.sum(0)
            lam = np.full(k, 1 / k)
            for _ in range(iterations):
                ratio = w / np.maximum(((x * lam)[a] * x[b]).sum(1), 1e-300)
                pull = x * lam * np.stack([np.bincount(a, ratio * x[b, j], n) for j in range(k)], 1)
                new = alpha * pull + ((1 - alpha) * past if before else (1 - alpha) * pull)
                lam = np.maximum(new.sum(0), 1e-300)
                moved = np.abs(new / lam - x).max()
                x, lam = new / lam, lam / lam.sum()
                if moved < tolerance:
                    break
            soft = x * lam
            before = dict(zip(nodes.tolist(), soft, strict=True))
            out += [(t, int(c), int(v), "core") for v, c in zip(nodes, soft.argmax(1), strict=True)]
        return pd.DataFrame(out, columns=["t", "cluster_id", "node", "role"])

    return edges.select("t", "src", "dst").withColumn("one", F.lit(1)).groupBy("one").applyInPandas(lambda f: one(f.drop(columns="one")), CLUSTERS)


def _graph(frame: pd.DataFrame):
    nodes, ends = np.unique(np.concatenate([frame["src"], frame["dst"]]), return_inverse=True)
    return nodes, ends[: len(frame)], ends[len(frame) :], frame["sigma_s"].to_numpy(float)


def agglomerative_modularity(smooth: DataFrame) -> DataFrame:
    """(t, q, n_clusters, steps): merging, from single nodes, the pair that raises modularity most; one task a snapshot."""

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        nodes, a, b, w = _graph(frame)
        total = 2 * w.sum()
        tie: list[dict[int, float]] = [{} for _ in nodes]
        for x, y, s in zip(a, b, w, strict=True):
            tie[x][y] = tie[y][x] = tie[x].get(y, 0) + s / total
        reach = np.array([sum(d.values()) for d in tie])
        q, steps, alive = -float((reach**2).sum()), 0, set(range(len(nodes)))
        while True:
            best = max(((2 * (s - reach[x] * reach[y]), -x, -y) for x in alive for y, s in tie[x].items() if x < y), default=(0, 0, 0))
            if best[0] <= 1e-12:
                break
            x, y = -best[1], -best[2]
            q, steps = q + best[0], steps + 1
            for z, s in tie[y].items():
                tie[z].pop(y)
                if z != x:
                    tie[x][z] = tie[z][x] = tie[x].get(z, 0) + s
            tie[x].pop(y, None)
            reach[x] += reach[y]
            alive.discard(y)
        return pd.DataFrame([(int(frame["t"].iloc[0]), q, len(alive), steps)], columns=["t", "q", "n_clusters", "steps"])

    return smooth.select("t", "src", "dst", "sigma_s").groupBy("t").applyInPandas(one, "t int, q double, n_clusters int, steps int")


def divisive_modularity(smooth: DataFrame, mu: int = 2) -> DataFrame:
    """(t, eps, q, n_clusters, steps): the best level when the threshold rises through every distinct value; steps are those that split something."""
    from commflow.operators.epsilon import LevelGraph

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        graph = LevelGraph(frame["src"].to_numpy(), frame["dst"].to_numpy(), frame["sigma_s"].to_numpy(), mu)
        best, steps, before = (-9.0, 0.0, 0), 0, None
        for eps in np.unique(frame["sigma_s"]):
            label = graph.labels(float(eps))
            steps += before is not None and not np.array_equal(label, before)
            before = label
            q, n = graph.quality(label)
            if q > best[0]:
                best = (q, float(eps), n)
        return pd.DataFrame([(int(frame["t"].iloc[0]), best[1], best[0], best[2], steps)], columns=["t", "eps", "q", "n_clusters", "steps"])

    return smooth.select("t", "src", "dst", "sigma_s").groupBy("t").applyInPandas(one, "t int, eps double, q double, n_clusters int, steps int")


def result_smoothing(unsmoothed: DataFrame, edges: DataFrame, alpha: float, rounds: int = 20) -> DataFrame:
    """Smoothing of results: nodes move to a neighbour's or their earlier cluster while the pairwise cost falls.

    (t, cluster_id, node, role, moves). Snapshots follow one another, each from
    the adjusted one before; a network is one task.
    """
    rows = unsmoothed.select("t", "node", "cluster_id").join(edges.select("t", F.explode(F.array(F.struct(F.col("src").alias("node"), F.col("dst").alias("nbr")), F.struct(F.col("dst").alias("node"), F.col("src").alias("nbr")))).alias("e")).select("t", "e.node", "e.nbr").groupBy("t", "node").agg(F.collect_set("nbr").alias("nbrs")), ["t", "node"])

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        before: dict[int, int] = {}
        out = []
        for t, part in frame.groupby("t"):
            own = dict(zip(part["node"], part["cluster_id"], strict=True))
            now, moves = dict(own), 0
            size, first_size, past_size = Counter(now.values()), Counter(own.values()), Counter(c for v, c in before.items() if v in own)
            known = Counter(now[v] for v in own if v in before)  # members that were there before
            with_first = Counter((now[v], own[v]) for v in own)
            with_past = Counter((now[v], before[v]) for v in own if v in before)
            order = sorted(zip(part["node"], part["nbrs"], strict=True), key=lambda x: x[0])
            for _ in range(rounds):
                moved = 0
                for v, nbrs in order:
                    mine, was = own[v], before.get(v)

                    def cost(c, v=v, mine=mine, was=was, now=now, size=size, known=known, with_first=with_first, with_past=with_past, first_size=first_size, past_size=past_size):
                        """Pairs that differ from the own and the earlier clusters with v in c, from sizes of what they share."""
                        new = now[v] != c
                        own_part = size[c] + new + first_size[mine] - 2 * (with_first[c, mine] + new)
                        if was is None:
                            return alpha * own_part + (1 - alpha) * 0
                        return alpha * own_part + (1 - alpha) * (known[c] + new + past_size[was] - 2 * (with_past[c, was] + new))

                    options = {now[u] for u in nbrs if u in now} | {now[v]}
                    best = min(sorted(options), key=lambda c: (cost(c), c != now[v]))
                    if best != now[v]:
                        for c, step in ((now[v], -1), (best, 1)):
                            size[c] += step
                            with_first[c, mine] += step
                            if was is not None:
                                known[c] += step
                                with_past[c, was] += step
                        now[v] = best
                        moved += 1
                moves += moved
                if not moved:
                    break
            before = now
            out += [(t, c, v, "core", moves) for v, c in now.items()]
        return pd.DataFrame(out, columns=["t", "cluster_id", "node", "role", "moves"])

    return rows.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(lambda f: one(f.drop(columns="one").sort_values(["t", "node"])), CLUSTERS + ", moves int")


def kmeans_clusters(edges: DataFrame, k: int, dimensions: int = 32, seed: int = 1) -> DataFrame:
    """Partitioning of each snapshot by k-means on hashed neighbourhood vectors."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    from commflow.operators.similarity import adjacency

    slot = F.pmod(F.xxhash64("nbr"), F.lit(dimensions)).cast("int")
    vectors = adjacency(edges).groupBy("t", "node").agg(F.collect_list(slot).alias("s"))
    counts = F.transform(F.sequence(F.lit(0), F.lit(dimensions - 1)), lambda i: F.size(F.filter("s", lambda x: x == i)).cast("double"))
    rows = vectors.select("t", "node", array_to_vector(counts).alias("features"))
    rows = rows.checkpoint()
    out = None
    for t in sorted(r["t"] for r in rows.select("t").distinct().collect()):  # one model a snapshot
        part = rows.where(F.col("t") == t)
        found = KMeans(k=k, seed=seed).fit(part).transform(part).select("t", F.col("prediction").cast("long").alias("cluster_id"), "node", F.lit("core").alias("role"))
        out = found if out is None else out.unionByName(found)
    return out


def label_propagation(smooth: DataFrame, rounds: int = 20) -> DataFrame:
    """Clusters of each snapshot by propagation: every node takes the label with most similarity around it, ties to the smallest.

    All nodes move at once, each keeping half of its own weight for its label, which ends swings between two sides.
    """
    ends = smooth.select("t", F.col("src").alias("node"), F.col("dst").alias("nbr"), "sigma_s").unionByName(smooth.select("t", F.col("dst").alias("node"), F.col("src").alias("nbr"), "sigma_s")).checkpoint()
    own = ends.groupBy("t", "node").agg((F.sum("sigma_s") / 2).alias("sigma_s")).checkpoint()
    now = own.select("t", "node", F.col("node").alias("label")).checkpoint()
    for _ in range(rounds):
        votes = ends.join(now.withColumnRenamed("node", "nbr"), ["t", "nbr"]).select("t", "node", "label", "sigma_s").unionByName(own.join(now, ["t", "node"]).select("t", "node", "label", "sigma_s"))
        best = votes.groupBy("t", "node", "label").agg(F.round(F.sum("sigma_s"), 9).alias("w")).groupBy("t", "node").agg(F.max_by("label", F.struct("w", -F.col("label"))).alias("next"))
        step = now.join(best, ["t", "node"]).checkpoint()
        now = step.select("t", "node", F.col("next").alias("label"))
        if step.where("label <> next").isEmpty():
            break
    smallest = now.groupBy("t", "label").agg(F.min("node").alias("cluster_id"))
    return now.join(smallest, ["t", "label"]).select("t", "cluster_id", "node", F.lit("core").alias("role"))
