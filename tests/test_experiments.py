"""Baselines, searches, the live feed and the experiments' shapes."""

import itertools
import random
import time

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from commflow.baselines import methods
from commflow.functions import measures
from commflow.operators import epsilon, lifecycle, mapping
from commflow.operators.components import ensure_checkpoint_folder
from commflow.plans import catalogue, experiment_queries
from commflow.plans.engine import EvolveParams, evolve
from commflow.sources import networks as N
from commflow.sources import planted as P
from commflow.sources import storage
from commflow.streaming.feed import SnapshotKeeper, evolve_stream

D = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def smooth(spark):
    ensure_checkpoint_folder(spark)
    rng = random.Random(5)
    rows = [(t, a, b, round(rng.random() * (1.0 if a // 6 == b // 6 else 0.5), 9)) for t in range(3) for a in range(24) for b in range(a + 1, 24) if rng.random() < (0.8 if a // 6 == b // 6 else 0.15)]
    return spark.createDataFrame(rows, "t int, src long, dst long, sigma_s double").checkpoint()


@pytest.mark.parametrize("mu, patience", [(2, 0), (2, 2), (3, 0)])
def test_search_in_one_task_and_by_rounds_agree(smooth, mu, patience):
    key = lambda r: (r["t"], r["level"], r["move"])
    one, rounds = (sorted(epsilon.search_eps(smooth, mu, patience=patience, one_task=n).collect(), key=key) for n in (10**6, 0))
    assert [(*key(r), r["n_clusters"]) for r in one] == [(*key(r), r["n_clusters"]) for r in rounds]
    assert np.allclose([r["q"] for r in one], [r["q"] for r in rounds], atol=1e-9)


def test_joining_clusters_equals_finding_them_again(smooth):
    rows = smooth.where("t = 0").toPandas()
    graph = epsilon.LevelGraph(rows["src"].to_numpy(), rows["dst"].to_numpy(), rows["sigma_s"].to_numpy(), 2)
    label = None
    for eps in np.arange(1, 0, -0.05):
        label = graph.labels(eps, label)
        assert (label == graph.labels(eps)).all()


def test_seed_in_one_task(smooth):
    for mu in (2, 3):
        want = {r["t"]: r["eps"] for r in epsilon.seed_eps(smooth, mu).collect()}
        for t, rows in smooth.toPandas().groupby("t"):
            assert epsilon.seed_of(rows["src"].to_numpy(), rows["dst"].to_numpy(), rows["sigma_s"].to_numpy(), mu) == pytest.approx(want[t])


def test_merging_dividing_and_propagation(smooth):
    """Merging never falls below single nodes and reaches the planted groups' quality; dividing takes at least a step for each cluster."""
    climb = {r["t"]: r for r in epsilon.best_eps(epsilon.search_eps(smooth)).collect()}
    for r in methods.agglomerative_modularity(smooth).collect():
        assert r["steps"] == 24 - r["n_clusters"] and r["q"] > 0.9 * climb[r["t"]]["q"]
    for r in methods.divisive_modularity(smooth).collect():
        assert r["q"] >= climb[r["t"]]["q"] - 1e-9 and r["steps"] >= r["n_clusters"] - 1
    found = methods.label_propagation(smooth).collect()
    assert len(found) == 72 and all(r["cluster_id"] <= r["node"] for r in found)


def test_soft_factor_and_kmeans_find_separate_groups(spark):
    ensure_checkpoint_folder(spark)
    rows = [(t, a, b, 1.0) for t in (0, 1) for g in range(3) for a in range(8 * g, 8 * g + 8) for b in range(a + 1, 8 * g + 8)]
    edges = spark.createDataFrame(rows, "t int, src long, dst long, weight double")
    truth = N.nodes_of(edges).withColumn("community", F.floor(F.col("node") / 8))
    for found in (methods.soft_factor(edges, 3, seed=4), methods.kmeans_clusters(edges, 3)):
        assert min(r["nmi"] for r in measures.nmi(found, truth).collect()) > 0.7


def test_result_smoothing_lowers_changes(spark):
    ensure_checkpoint_folder(spark)
    clique = lambda t, g: [(t, a, b, 1.0) for a, b in itertools.combinations(g, 2)]
    edges = spark.createDataFrame([*clique(0, range(6)), *clique(0, range(6, 12)), *clique(1, range(6)), *clique(1, range(6, 12)), (1, 5, 6, 1.0)], "t int, src long, dst long, weight double")
    own = spark.createDataFrame([(t, 0 if v < (6 if t == 0 else 7) else 6, v, "core") for t in (0, 1) for v in range(12)], "t int, cluster_id long, node long, role string")
    pulled = {r["node"]: r["cluster_id"] for r in methods.result_smoothing(own, edges, 0.2).where("t = 1").collect()}
    kept = {r["node"]: r["cluster_id"] for r in methods.result_smoothing(own, edges, 1.0).where("t = 1").collect()}
    assert pulled[6] == 6 and kept[6] == 0


def test_result_smoothing_of_large_clusters(spark):
    """A move is weighed by sizes, not by going through both clusters: two clusters of 12,000 nodes take seconds."""
    ensure_checkpoint_folder(spark)
    half, both = 12_000, range(24_000)
    rows = [(t, v, v // half * half + (v + k) % half, 1.0) for t in (0, 1) for v in both for k in (1, 2)] + [(1, half - 1, half, 1.0)]
    edges = spark.createDataFrame(pd.DataFrame(rows, columns=["t", "src", "dst", "weight"]))
    own = spark.createDataFrame(pd.DataFrame([(t, 0 if v < half + (t == 1) else half, v, "core") for t in (0, 1) for v in both], columns=["t", "cluster_id", "node", "role"]))
    begun = time.monotonic()
    got = {r["node"]: r["cluster_id"] for r in methods.result_smoothing(own, edges, 0.2).where("t = 1").collect()}
    assert got[half] == half and len(got) == len(both) and time.monotonic() - begun < 40


def test_greedy_skip_against_a_loop_and_the_optimum(spark):
    ensure_checkpoint_folder(spark)
    rng = np.random.default_rng(7)
    rows = [(t, a, b, float(np.round(rng.normal(0.02, 0.1), 6))) for t in range(1, 9) for a in range(4) for b in range(4) if rng.random() < 0.7]
    units = spark.createDataFrame(rows, "t int, c_prev long, c_cur long, unit_mi double").checkpoint()
    got = {(r["t"], r["c_prev"], r["c_cur"]): r["mi_gain"] for r in mapping.greedy_skip(units).collect()}
    want, mi = {}, {}
    for t in range(1, 9):
        alive = {(a, b): x for k, a, b, x in rows if k == t}
        used = set()
        for (a, b), x in sorted(alive.items(), key=lambda c: (-c[1], c[0])):
            if ("p", a) in used or ("q", b) in used:
                continue
            lost = {c for c in alive if (c[0] == a) != (c[1] == b)}
            gain = -sum(alive[c] for c in lost)
            if gain >= -1e-12:
                want[t, a, b] = gain
                alive = {c: v for c, v in alive.items() if c not in lost}
                used |= {("p", a), ("q", b)}
        mi[t] = sum(alive.values())
    assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k]) for k in got)
    best = {r["t"]: r["mi"] for r in mapping.optimal_map(units).collect()}
    assert all(mi[t] <= best[t] + 1e-9 for t in mi)
    stopped = mapping.greedy_map(units).collect()
    assert {(r["t"], r["c_prev"], r["c_cur"]) for r in stopped} <= got.keys()
    sides = mapping.greedy_skip(units).groupBy("t").agg(F.count("*").alias("n"), F.count_distinct("c_prev").alias("p"), F.count_distinct("c_cur").alias("q")).collect()
    assert all(r["n"] == r["p"] == r["q"] <= 4 for r in sides)  # no more mappings than the smaller side


def test_jaccard_matching(spark):
    ensure_checkpoint_folder(spark)
    rows = [(0, 1, v, "core") for v in range(6)] + [(0, 9, v, "core") for v in range(9, 12)] + [(1, 1, v, "core") for v in range(1, 5)] + [(1, 5, v, "core") for v in (5, 9, 10, 11)]
    got = mapping.match_by_jaccard(spark.createDataFrame(rows, "t int, cluster_id long, node long, role string")).collect()
    assert sorted((r["c_prev"], r["c_cur"], round(r["jaccard"], 6)) for r in got) == [(1, 1, 0.666667), (9, 5, 0.75)]


def test_accuracy_on_communities_that_come_and_go(spark):
    """The smoothed method stays above the fixed-count one, which is worst while there are most communities."""
    ensure_checkpoint_folder(spark)
    truth = P.variable_truth(spark, D).checkpoint()
    edges = P.variable_edges(truth, 3).checkpoint()
    ours = {r["t"]: r["nmi"] for r in measures.nmi(evolve(edges, EvolveParams(), truth.select("t", "node")).clusters, truth).collect()}
    soft = {r["t"]: r["nmi"] for r in measures.nmi(methods.soft_factor(edges, 4, iterations=100), truth).collect()}
    assert min(ours.values()) > 0.95 and np.mean(list(ours.values())) > np.mean(list(soft.values())) + 0.05
    assert sorted(soft, key=soft.get)[0] in range(3, 8)


def test_carried_pairs_and_many_users(spark):
    """Buckets shrink to a microsecond at the least; documents of a widespread line are tied to the first alone."""
    ensure_checkpoint_folder(spark)
    assert N.user_cells(spark, D).where("bucket IS NULL").count() == 0
    small, all_pairs = N.doc_nearcopy(spark, D, most_docs=2), N.doc_nearcopy(spark, D, most_docs=10**9)
    assert small.count() < all_pairs.count()
    reach = lambda e: {r["node"]: r["component"] for r in N_components(e).collect()}
    assert reach(small) == reach(all_pairs)


def N_components(edges):
    from commflow.operators.components import components

    return components(edges)


def test_buckets_need_no_shuffle(spark):
    edges = storage.write_buckets(N.user_coactivity(spark, D), "cf_bucketed_edges", 4)
    try:
        before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        plan = edges.join(edges.withColumnRenamed("t", "u").drop("weight"), ["src", "dst"])._jdf.queryExecution().executedPlan().toString()
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        assert "Exchange" not in plan
    finally:
        spark.sql("DROP TABLE cf_bucketed_edges")


def test_stages_of_a_live_feed(spark, tmp_path):
    """Snapshots that arrive one by one get the stages that the whole network gets at once; what comes again changes nothing."""
    ensure_checkpoint_folder(spark)
    cells = N.user_cells(spark, D).where("t < 4")
    edges = N.pairs_within(cells, ["t", "bucket", "event_type"]).checkpoint()
    want = evolve(edges, EvolveParams(eps=0.4)).stages
    for t in range(4):
        cells.where(F.col("t") == t).write.mode("append").parquet(f"{tmp_path}/in")
    keeper = SnapshotKeeper(f"{tmp_path}/state")
    for _ in range(2):
        stream = spark.readStream.schema(cells.schema).parquet(f"{tmp_path}/in")
        evolve_stream(stream, keeper, f"{tmp_path}/checkpoint").awaitTermination()
    got = spark.read.parquet(*[f"{tmp_path}/state/stages/snapshot={t}" for t in range(1, 4)])
    assert sorted(map(str, got.select("t", "c_prev", "c_cur", "stage").collect())) == sorted(map(str, want.select("t", "c_prev", "c_cur", "stage").collect()))


FROM_TABLES = ["example_unit_mi", "purify_fixture", "greedy_fixture", "optimal_fixture", "link_matrix_pivot", "unit_mi_function", "example_forming", "planted_source_edges"]


@pytest.mark.parametrize("name", FROM_TABLES)
def test_examples_come_from_the_given_tables(spark, name):
    """The same rows as the SQL over the tables, and more than one small example has."""
    import duckdb

    with duckdb.connect() as db:
        for table in ("orders", "customer", "events"):
            db.sql(f"CREATE VIEW {table} AS SELECT * FROM '{D}/{table}.parquet'")
        want = db.sql(catalogue.ORACLES[name])
        found = catalogue.QUERIES[name](spark, D).select(*want.columns).collect()
        assert len(found) > 4 and sorted(map(tuple, found)) == sorted(want.fetchall())


def test_lifetimes_of_all_weights_at_once(spark, monkeypatch):
    """One mapping for all weights, with the figures of a run for each."""
    edges = N.user_coactivity(spark, D).checkpoint()
    calls = []
    whole = experiment_queries.connected
    monkeypatch.setattr(experiment_queries, "connected", lambda *a: calls.append(1) or whole(*a))
    got = {r["alpha"]: (r["n_communities"], r["mean_length"]) for r in experiment_queries._lifetimes(edges, (0.2, 0.8)).collect()}
    for alpha in (0.2, 0.8):
        want = lifecycle.lifetime_stats(evolve(edges, EvolveParams(alpha=alpha)).communities).first()
        assert got[alpha] == (want["n_communities"], round(want["mean_length"], 6))
    assert len(calls) == 1


def test_lifetimes_store_pairs_once_for_all_weights(spark, monkeypatch):
    """No stored table has more rows than the edges or nodes of one weight, and a weight at a time, snapshot by snapshot, gives the same."""
    edges = N.user_coactivity(spark, D).checkpoint()
    want = sorted(map(tuple, experiment_queries._lifetimes(edges, (0.2, 0.8)).collect()))
    sizes, folders = [], []
    whole = experiment_queries.kept

    def kept(df):
        out = whole(df)
        sizes.append(out.count())
        folders.append(out.kept_at)
        return out

    monkeypatch.setattr(experiment_queries, "kept", kept)
    monkeypatch.setattr(experiment_queries, "ONE_TASK_EDGES", 0)
    assert sorted(map(tuple, experiment_queries._lifetimes(edges, (0.2, 0.8), together=1).collect())) == want
    assert len(sizes) > 4 and max(sizes) <= max(edges.count(), N.nodes_of(edges).count())
    path = spark._jvm.org.apache.hadoop.fs.Path
    assert not any(path(f).getFileSystem(spark._jsc.hadoopConfiguration()).exists(path(f)) for f in folders)
