"""The whole method over a dynamic network."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from commflow.operators import lifecycle, links, mapping
from commflow.operators.components import ensure_checkpoint_folder
from commflow.operators.density import density_clusters
from commflow.operators.epsilon import ONE_TASK_EDGES, TRACE, best_eps, search_eps, walk_eps
from commflow.operators.similarity import structural_similarity, weighted_similarity
from commflow.operators.smoothing import carried_pairs, smooth_similarity
from commflow.sources.networks import nodes_of


@dataclass(frozen=True)
class EvolveParams:
    """Choices of a run. ``eps`` is a fixed threshold, or None to search one for every snapshot."""

    alpha: float = 0.8
    mu: int = 2
    eps: float | None = None
    step: float = 0.02
    gap: float = 0.01
    prior: str = "near"
    smoother: str = "blend"
    measure: str = "cosine"
    pair_domain: str = "current"
    zero_gain: str = "map"
    patience: int = 0


@dataclass
class EvolveResult:
    """Tables of a run."""

    smooth: DataFrame
    eps: DataFrame | None
    trace: DataFrame | None
    clusters: DataFrame
    cells: DataFrame
    units: DataFrame
    mapping: DataFrame
    stages: DataFrame
    communities: DataFrame


def smoothed(edges: DataFrame, nodes: DataFrame, p: EvolveParams) -> tuple[DataFrame, DataFrame | None, DataFrame | None]:
    """(smoothed similarities, thresholds, trace).

    With a searched threshold only that one number per snapshot is sequential:
    all similarities are computed first, and each snapshot adds its row to the
    table of thresholds that later snapshots' attached pairs start from. A small
    network is walked in one task, a larger one snapshot by snapshot.
    """
    sim = weighted_similarity(edges) if p.measure == "weighted" else structural_similarity(edges, p.measure)
    if p.pair_domain == "carry":
        sim = carried_pairs(sim, nodes)
    sim = sim.select("t", "src", "dst", "sigma_raw").checkpoint()
    if p.eps is not None:
        return smooth_similarity(sim, nodes, p.alpha, p.eps, p.gap, p.prior, p.smoother).checkpoint(), None, None
    spark = edges.sparkSession
    if p.alpha == 1:
        smooth = smooth_similarity(sim, nodes, 1.0, 0.0, p.gap, p.prior, p.smoother).checkpoint()
        trace = search_eps(smooth, p.mu, p.step, patience=p.patience).checkpoint()
        return smooth, best_eps(trace).select("t", "eps"), trace
    folded = smooth_similarity(sim, nodes, p.alpha, spark.createDataFrame([], "t int, eps double"), p.gap, p.prior, p.smoother)
    folded = folded.withColumn("t_base", F.col("t") - F.when(F.col("coef") > 0, F.round(F.log(F.col("coef")) / F.log(F.lit(1 - p.alpha)) - 1) if 0 < p.alpha < 1 else F.lit(0)).otherwise(0)).checkpoint()
    if folded.count() <= ONE_TASK_EDGES:
        rows = folded.select(F.lit(0).alias("net"), F.lit(float(p.alpha)).alias("alpha"), "t", "src", "dst", "sigma_raw", "const", "coef", F.col("t_base").cast("int").alias("t_base"))
        trace = walk_eps(rows, ["net"], p.mu, p.step, p.gap, p.patience).drop("net").checkpoint()
        eps = best_eps(trace).select("t", "eps")
        return smooth_similarity(sim, nodes, p.alpha, eps, p.gap, p.prior, p.smoother).checkpoint(), eps, trace
    known, traces = stepwise_eps(folded, p.alpha, p)
    eps = spark.createDataFrame(known, "t int, eps double")
    smooth = smooth_similarity(sim, nodes, p.alpha, eps, p.gap, p.prior, p.smoother).checkpoint()
    return smooth, eps, spark.createDataFrame(traces, TRACE)


def stepwise_eps(folded: DataFrame, alpha: float, p: EvolveParams) -> tuple[list[tuple[int, float]], list[tuple]]:
    """(thresholds, traces) of a large network (t, src, dst, sigma_raw, const, coef, t_base), snapshot by snapshot."""
    spark = folded.sparkSession
    known: list[tuple[int, float]] = []
    traces: list[tuple] = []
    for t in sorted(r["t"] for r in folded.select("t").distinct().collect()):  # one row a snapshot
        table = spark.createDataFrame(known or [(-1, 0.0)], "t_base int, eps_base double")
        now = folded.where(F.col("t") == t).withColumn("t_base", F.col("t_base").cast("int")).join(F.broadcast(table), "t_base", "left")
        # a pair attached now is active at a threshold iff its similarity reaches the threshold moved by this much
        shift = p.gap * (1 - alpha) / alpha if alpha else 9.0
        key = F.when(F.col("coef") == 0, F.col("const")).when(F.col("t_base") == t, F.col("sigma_raw") - shift).otherwise(F.col("const") + F.col("coef") * (F.col("eps_base") - p.gap))
        found = search_eps(now.select("t", "src", "dst", F.round(key, 9).alias("sigma_s")), p.mu, p.step, patience=p.patience).collect()  # a few levels
        traces += [tuple(r) for r in found]
        known.append((t, max((abs(r["level"]), r["eps"]) for r in found if r["move"] in ("seed", "up", "down"))[1]))
    return known, traces


def evolve(edges: DataFrame, params: EvolveParams = EvolveParams(), nodes: DataFrame | None = None, clusterer=None) -> EvolveResult:
    """Clusters of every snapshot, their mapping from step to step, stages and communities.

    ``clusterer`` is another way from the smoothed similarities to clusters
    (t, cluster_id, node, role); smoothing and mapping stay as they are.
    """
    edges, nodes, smooth, eps, trace, clusters = clustered(edges, params, nodes, clusterer)
    return connected(edges, nodes, clusters, params, smooth, eps, trace)


def clustered(edges: DataFrame, params: EvolveParams = EvolveParams(), nodes: DataFrame | None = None, clusterer=None) -> tuple:
    """(edges, nodes, smooth, eps, trace, clusters): ``evolve`` up to the clusters, without their mapping."""
    ensure_checkpoint_folder(edges.sparkSession)
    edges = edges.select("t", "src", "dst", "weight").checkpoint()
    nodes = nodes if nodes is not None else nodes_of(edges)
    smooth, eps, trace = smoothed(edges, nodes, params)
    clusters = (clusterer(smooth) if clusterer else density_clusters(smooth, eps if eps is not None else params.eps, params.mu)).checkpoint()
    return edges, nodes, smooth, eps, trace, clusters


def connected(edges: DataFrame, nodes: DataFrame, clusters: DataFrame, params: EvolveParams = EvolveParams(), smooth=None, eps=None, trace=None) -> EvolveResult:
    """Mapping, stages and communities of given clusters."""
    cells = links.link_cells(clusters, edges).checkpoint()
    units = mapping.unit_mi(cells, links.link_margins(clusters, edges, nodes), links.link_total(edges, nodes)).checkpoint()
    pairs = mapping.greedy_map(units, params.zero_gain).checkpoint()
    return EvolveResult(smooth, eps, trace, clusters, cells, units, pairs, lifecycle.stages(pairs, clusters), lifecycle.communities(pairs, clusters))
