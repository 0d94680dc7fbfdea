"""The density threshold: its seed, the whole curve, and the climb to the best modularity."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.operators.components import passing
from commflow.operators.density import density_clusters
from commflow.operators.modularity import modularity_sim
from commflow.operators.similarity import both_ways

STEP = 0.02
#: Edges of one snapshot up to which its climb runs in one task.
ONE_TASK_EDGES = 2_000_000


def mu_th_similarity(smooth: DataFrame, mu: int) -> DataFrame:
    """(t, node, sigma): the mu-th largest similarity in each closed neighbourhood, the node's own 1 first."""
    s = smooth.select("t", F.col("src").alias("node"), "sigma_s").unionByName(smooth.select("t", F.col("dst").alias("node"), "sigma_s"))
    if mu <= 1:
        return s.select("t", "node").distinct().withColumn("sigma", F.lit(1.0))
    rank = F.row_number().over(Window.partitionBy("t", "node").orderBy(F.desc("sigma_s")))
    return s.withColumn("r", rank).where(F.col("r") == mu - 1).select("t", "node", F.col("sigma_s").alias("sigma"))


def seed_eps(smooth: DataFrame, mu: int, rate: float = 1.0, seed: int = 1) -> DataFrame:
    """(t, eps): median over a sample of nodes, chosen by md5, of the mu-th similarity."""
    from commflow.sources.planted import coin

    values = mu_th_similarity(smooth, mu)
    if rate < 1:
        values = values.where(coin(F.lit(seed), F.col("node")) < rate)
    return values.groupBy("t").agg(F.percentile("sigma", F.lit(0.5)).alias("eps"))


def sweep_eps(smooth: DataFrame, levels: list[float], mu: int = 2) -> DataFrame:
    """(t, eps, q, n_clusters) at every level of every snapshot, all in one run."""
    spark = smooth.sparkSession
    count = len(levels)
    grid = spark.createDataFrame([(k, float(e)) for k, e in enumerate(levels)], "k int, eps double")
    spread = smooth.crossJoin(F.broadcast(grid))  # the grid is a parameter
    keyed = spread.select((F.col("t") * count + F.col("k")).cast("int").alias("t"), "src", "dst", "sigma_s")
    at = grid.crossJoin(F.broadcast(smooth.select(F.col("t").alias("snapshot")).distinct())).select((F.col("snapshot") * count + F.col("k")).cast("int").alias("t"), "eps", "snapshot")
    clusters = density_clusters(keyed, at.select("t", "eps"), mu)
    return modularity_sim(clusters, keyed).join(F.broadcast(at), "t").select(F.col("snapshot").alias("t"), "eps", "q", "n_clusters")


class LevelGraph:
    """One snapshot whose clusters and modularity can be had at any level, for the climb in one task."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, sigma: np.ndarray, mu: int):
        self.nodes, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
        self.a, self.b, self.w = ends[: len(src)], ends[len(src) :], np.asarray(sigma, float)
        self.n, self.mu, self.total = len(self.nodes), mu, 2 * self.w.sum()
        self.strength = np.bincount(self.a, self.w, self.n) + np.bincount(self.b, self.w, self.n)

    def labels(self, eps: float, higher: np.ndarray | None = None) -> np.ndarray:
        """Cluster of each node (its smallest core), -1 for noise.

        Where the clusters at a higher level are given, they are joined rather
        than found again: whatever was one cluster there is one here.
        """
        near = self.w >= eps
        a, b, w = self.a[near], self.b[near], self.w[near]
        core = np.bincount(a, minlength=self.n) + np.bincount(b, minlength=self.n) + 1 >= self.mu
        label = np.where(core, np.arange(self.n), self.n)
        if higher is not None and self.mu <= 2:
            label = np.where(higher >= 0, higher, label)
        tied = core[a] & core[b]
        x, y = a[tied], b[tied]
        while True:
            old = label.copy()
            least = np.minimum(label[x], label[y])
            np.minimum.at(label, x, least)
            np.minimum.at(label, y, least)
            label[core] = label[label[core]]
            if (old == label).all():
                break
        best: dict[int, tuple] = {}
        for p, q, s in zip(np.concatenate([a, b]), np.concatenate([b, a]), np.concatenate([w, w]), strict=True) if self.mu > 2 else ():
            if core[p] and not core[q]:
                best[q] = min(best.get(q, (9.0, 0)), (-s, label[p]))
        for q, (_, c) in best.items():
            label[q] = c
        return np.where(label < self.n, label, -1)

    def quality(self, label: np.ndarray) -> tuple[float, int]:
        """Modularity and number of clusters."""
        on = label >= 0
        inside = on[self.a] & (label[self.a] == label[self.b])
        within = 2 * np.bincount(label[self.a[inside]], self.w[inside], self.n)
        reach = np.bincount(label[on], self.strength[on], self.n)
        q = (within / self.total - (reach / self.total) ** 2).sum() if self.total else 0.0
        return float(q), len(np.unique(label[on]))


def climb(graph: LevelGraph, seed: float, step: float, patience: int = 0) -> list[tuple[int, float, float, int, str]]:
    """(level, eps, q, n_clusters, move) of every level looked at, from the seed on to the side that rises.

    Levels are counted in steps from the seed. The move is 'seed', 'probe',
    'up', 'down' or 'stop'; the best level is the last accepted one.
    """

    found: dict[int, np.ndarray] = {}

    def at(k: int) -> tuple[float, float, int]:
        eps = round(seed + k * step, 9)
        found[k] = graph.labels(eps, found.get(k + 1))
        return (eps, *graph.quality(found[k]))

    seen = {k: at(k) for k in (1, 0, -1)}
    trace = [(0, *seen[0], "seed")]
    side = max((1, -1), key=lambda k: seen[k][1])
    trace.append((-side, *seen[-side], "probe"))
    if seen[side][1] <= seen[0][1] + 1e-12 and not patience:
        return [*trace, (side, *seen[side], "stop")]
    best, k, waited = 0, side, 0
    top = seen[0][1]
    while 0 < seed + k * step < 1 + step:
        now = seen.get(k) or at(k)
        rises = now[1] > top + 1e-12
        trace.append((k, *now, ("up" if side > 0 else "down") if rises else "stop"))
        if rises:
            best, top, waited = k, now[1], 0
        else:
            waited += 1
            if waited > patience:
                break
        k += side
    return trace


TRACE = "t int, level int, eps double, q double, n_clusters int, move string"


def search_eps(smooth: DataFrame, mu: int = 2, step: float = STEP, seeds: DataFrame | None = None, patience: int = 0, one_task: int = ONE_TASK_EDGES) -> DataFrame:
    """The trace of every snapshot's climb.

    Snapshots of at most ``one_task`` edges are climbed in one task each, larger
    ones by rounds over the whole table; the trace is the same.
    """
    seeds = seeds if seeds is not None else seed_eps(smooth, mu)
    sizes = {r["t"]: r["n"] for r in smooth.groupBy("t").agg(F.count("*").alias("n")).collect()}  # one row a snapshot
    large = [t for t, n in sizes.items() if n > one_task]
    rows = smooth.select("t", "src", "dst", "sigma_s")
    if not large:
        return _climbed(rows, seeds, mu, step, patience)
    far = F.col("t").isin(large)
    done = ladder_search(rows.where(far), seeds.where(far), mu, step, patience)
    return done if len(large) == len(sizes) else _climbed(rows.where(~far), seeds, mu, step, patience).unionByName(done)


def _climbed(rows: DataFrame, seeds: DataFrame, mu: int, step: float, patience: int) -> DataFrame:
    def one(frame: pd.DataFrame) -> pd.DataFrame:
        graph = LevelGraph(frame["src"].to_numpy(), frame["dst"].to_numpy(), frame["sigma_s"].to_numpy(), mu)
        found = climb(graph, float(frame["eps"].iloc[0]), step, patience)
        return pd.DataFrame([(int(frame["t"].iloc[0]), *x) for x in found], columns=[x.split()[0] for x in TRACE.split(", ")])

    return rows.join(F.broadcast(seeds), "t").groupBy("t").applyInPandas(one, TRACE)  # one row a snapshot


def seed_of(src: np.ndarray, dst: np.ndarray, sigma: np.ndarray, mu: int) -> float:
    """``seed_eps`` of one snapshot in one task."""
    if mu <= 1:
        return 1.0
    node, s = np.concatenate([src, dst]), np.concatenate([sigma, sigma])
    order = np.lexsort((-s, node))
    node, s = node[order], s[order]
    first = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]]))
    size = np.diff(np.append(first, len(node)))
    return float(np.median(s[first[size >= mu - 1] + mu - 2]))


def walk_eps(folded: DataFrame, keys: list[str], mu: int, step: float, gap: float, patience: int = 0) -> DataFrame:
    """(keys, trace): the climbs of all snapshots one after the other, each network in one task.

    ``folded`` has keys, alpha, t, src, dst, sigma_raw, const, coef and t_base: a
    pair attached at t_base starts from the threshold found there.
    """

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        known: dict[int, float] = {}
        alpha = float(frame["alpha"].iloc[0])
        shift = gap * (1 - alpha) / alpha if alpha else 9.0
        out = []
        for t, part in frame.groupby("t"):
            coef, base = part["coef"].to_numpy(), part["t_base"].to_numpy()
            started = np.array([known.get(int(x), 0.0) for x in base])
            key = np.where(coef == 0, part["const"], np.where(base == t, part["sigma_raw"] - shift, part["const"] + coef * (started - gap))).round(9)
            src, dst = part["src"].to_numpy(), part["dst"].to_numpy()
            found = climb(LevelGraph(src, dst, key, mu), seed_of(src, dst, key, mu), step, patience)
            known[int(t)] = max((abs(x[0]), x[1]) for x in found if x[4] in ("seed", "up", "down"))[1]
            out += [(*(frame[k].iloc[0] for k in keys), int(t), *x) for x in found]
        return pd.DataFrame(out, columns=[*keys, *(x.split()[0] for x in TRACE.split(", "))])

    kinds = {f.name: f.dataType.simpleString() for f in folded.schema.fields}
    return folded.groupBy(*keys).applyInPandas(one, ", ".join([*(f"{k} {kinds[k]}" for k in keys), TRACE]))


def best_eps(trace: DataFrame) -> DataFrame:
    """(t, eps, q, n_clusters, moves): where each climb ended and how many steps it accepted."""
    good = trace.where("move IN ('seed', 'up', 'down')")
    top = good.groupBy("t").agg(F.max_by(F.struct("eps", "q", "n_clusters"), F.abs("level")).alias("b"), (F.count("*") - 1).alias("moves"))
    return top.select("t", "b.eps", "b.q", "b.n_clusters", "moves")


def ladder_search(smooth: DataFrame, seeds: DataFrame, mu: int = 2, step: float = STEP, patience: int = 0) -> DataFrame:
    """The same trace by rounds over the whole table, for snapshots of any size; all of them climb at once."""
    spark = smooth.sparkSession
    seed = {r["t"]: r["eps"] for r in seeds.collect()}  # one row a snapshot
    level = lambda t, k: round(seed[t] + k * step, 9)

    def quality(levels: dict[int, int]) -> dict[int, tuple[float, float, int]]:
        table = spark.createDataFrame([(t, level(t, k)) for t, k in levels.items()], "t int, eps double")
        some = smooth.join(F.broadcast(table.select("t")), "t", "left_semi")
        with passing():
            got = {r["t"]: (r["q"], r["n_clusters"]) for r in modularity_sim(density_clusters(some, table, mu), some).collect()}  # one row a snapshot
        return {t: (level(t, k), *got.get(t, (0.0, 0))) for t, k in levels.items()}

    seen = {(t, k): x for k in (0, 1, -1) for t, x in quality({t: k for t in seed}).items()}
    trace: list[tuple] = []
    state = {}
    for t in seed:
        side = max((1, -1), key=lambda k: seen[t, k][1])
        trace += [(t, 0, *seen[t, 0], "seed"), (t, -side, *seen[t, -side], "probe")]
        if seen[t, side][1] <= seen[t, 0][1] + 1e-12 and not patience:
            trace.append((t, side, *seen[t, side], "stop"))
        else:
            state[t] = (side, side, seen[t, 0][1], 0)  # side, next level, best so far, levels waited
    while state := {t: x for t, x in state.items() if 0 < seed[t] + x[1] * step < 1 + step}:
        seen |= {(t, state[t][1]): x for t, x in quality({t: x[1] for t, x in state.items() if (t, x[1]) not in seen}).items()} if any((t, x[1]) not in seen for t, x in state.items()) else {}
        for t, (side, k, top, waited) in list(state.items()):
            rises = seen[t, k][1] > top + 1e-12
            trace.append((t, k, *seen[t, k], ("up" if side > 0 else "down") if rises else "stop"))
            waited = 0 if rises else waited + 1
            if waited > patience:
                del state[t]
            else:
                state[t] = (side, k + side, seen[t, k][1] if rises else top, waited)
    return spark.createDataFrame(trace, TRACE)
