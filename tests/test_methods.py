"""Definitions, limits and the worked example."""

import itertools
import math
import random

import numpy as np
import pytest

from commflow.operators import density, epsilon, lifecycle, links, mapping, similarity, smoothing
from commflow.operators.components import components, ensure_checkpoint_folder, least_reached
from commflow.plans.experiment_queries import example
from commflow.sources.networks import nodes_of

EDGE = "t int, src long, dst long, weight double"


def net(spark, pairs):
    ensure_checkpoint_folder(spark)
    return spark.createDataFrame([(t, min(a, b), max(a, b), 1.0) for t, a, b in pairs], EDGE)


def clique(t, nodes):
    return [(t, a, b) for a, b in itertools.combinations(nodes, 2)]


def test_worked_example(spark):
    units = mapping.unit_mi(*example(spark)).collect()
    by = {(r["c_prev"], r["c_cur"]): r["unit_mi"] for r in units}
    assert by[1, 1] == pytest.approx(0.2340, abs=1e-4) and by[3, 3] == pytest.approx(0.1108, abs=1e-4)
    assert sum(by.values()) == pytest.approx(0.2868, abs=1e-4)
    pairs = mapping.greedy_map(mapping.unit_mi(*example(spark))).orderBy("pick_order").collect()
    assert [(r["c_prev"], r["c_cur"]) for r in pairs] == [(1, 1), (3, 3)]
    assert sum(by.values()) + sum(r["mi_gain"] for r in pairs) == pytest.approx(0.3448, abs=1e-4)


def test_clique_and_bridge(spark):
    e = net(spark, clique(0, range(5)) + clique(1, range(4)) + clique(1, range(10, 14)) + [(1, 3, 10)])
    rows = {(r["t"], r["src"], r["dst"]): r["sigma_raw"] for r in similarity.structural_similarity(e).collect()}
    assert all(v == pytest.approx(1) for (t, _, _), v in rows.items() if t == 0)
    assert rows[1, 3, 10] == pytest.approx(0.4) == min(v for (t, _, _), v in rows.items() if t == 1)


def test_clique_chain_has_all_links(spark):
    e = net(spark, [x for t in range(3) for x in clique(t, range(5))])
    s = similarity.structural_similarity(e).withColumn("sigma_s", similarity.F.round("sigma_raw", 9))
    c = density.density_clusters(s, 0.5).checkpoint()
    cells = links.link_density(links.link_cells(c, e), c).collect()
    assert [(r["links"], r["density"]) for r in cells] == [(25, 1.0)] * 2
    units = mapping.unit_mi(links.link_cells(c, e), links.link_margins(c, e, nodes_of(e)), links.link_total(e, nodes_of(e)))
    assert mapping.greedy_map(units, "stop").count() == 0
    chain = lifecycle.communities(mapping.greedy_map(units), c)
    assert lifecycle.chain_signature(chain, c).collect()[0]["signature"] == "5,5,5"


def test_attached_pair_starts_below_threshold(spark):
    e = net(spark, clique(0, [1, 2, 3]) + clique(1, [1, 2, 3]) + [(1, 3, 9)])
    sim = similarity.structural_similarity(e)
    got = {(r["src"], r["dst"]): r for r in smoothing.smooth_similarity(sim, nodes_of(e), 0.0, 0.5).where("t = 1").collect()}
    assert got[3, 9]["kind"] == "attached" and got[3, 9]["sigma_s"] == pytest.approx(0.49)
    assert got[1, 2]["sigma_s"] == pytest.approx(1.0)
    raw = smoothing.smooth_similarity(sim, nodes_of(e), 1.0, 0.5).collect()
    assert all(r["sigma_s"] == pytest.approx(r["sigma_raw"], abs=1e-8) for r in raw)


def test_blend_and_l1_optima():
    grid = np.linspace(0, 1, 1001)
    l1 = 0.8 * abs(0.9 - grid) + 0.2 * abs(0.3 - grid)
    l2 = 0.8 * (0.9 - grid) ** 2 + 0.2 * (0.3 - grid) ** 2
    assert grid[l1.argmin()] == pytest.approx(0.9) and grid[l2.argmin()] == pytest.approx(0.78)


@pytest.mark.parametrize("mu", [2, 3, 4])
def test_clusters_by_definition(spark, mu):
    rng = random.Random(mu)
    rows = [(0, a, b, rng.random()) for a, b in itertools.combinations(range(25), 2) if rng.random() < 0.15]
    ensure_checkpoint_folder(spark)
    s = spark.createDataFrame([(t, a, b, round(x, 9)) for t, a, b, x in rows], "t int, src long, dst long, sigma_s double")
    for eps in (0.3, 0.6):
        near = {v: {v} for v in range(25)}
        for _, a, b, x in rows:
            if round(x, 9) >= eps:
                near[a].add(b), near[b].add(a)
        core = {v for v in near if len(near[v]) >= mu}
        want = set()
        for v in core:
            seen, todo = {v}, [v]
            while todo:
                for y in near[todo.pop()]:
                    if y not in seen:
                        seen.add(y)
                        todo += [y] if y in core else []
            want.add(frozenset(seen))
        got = {}
        for r in density.density_clusters(s, eps, mu, overlap=True).collect():
            got.setdefault(r["cluster_id"], set()).add(r["node"])
        assert {frozenset(x) for x in got.values()} == want


def test_greedy_equals_sequential_loop(spark):
    rng = random.Random(5)
    cells = [(t, a, b, rng.uniform(-0.2, 1)) for t in range(1, 9) for a in range(6) for b in range(6) if rng.random() < 0.6]
    ensure_checkpoint_folder(spark)
    df = spark.createDataFrame(cells, "t int, c_prev long, c_cur long, unit_mi double")
    for zero in ("map", "stop"):
        got = {(r["t"], r["c_prev"], r["c_cur"]) for r in mapping.greedy_map(df, zero).collect()}
        want = set()
        for t in range(1, 9):
            u = {(a, b): x for s, a, b, x in cells if s == t}
            while u:
                (p, q), top = max(u.items(), key=lambda i: (i[1], -i[0][0], -i[0][1]))
                gain = -sum(x for (a, b), x in u.items() if (a == p) != (b == q))
                if gain < -1e-12 or (zero == "stop" and gain <= 1e-12):
                    break
                want.add((t, p, q))
                u = {k: x for k, x in u.items() if k[0] != p and k[1] != q}
        assert got == want


def test_components_rounds_equal_one_task(spark, monkeypatch):
    rng = random.Random(1)
    pairs = [(rng.randrange(200), rng.randrange(200)) for _ in range(120)] + [(k, k + 1) for k in range(300, 340)]
    ensure_checkpoint_folder(spark)
    df = spark.createDataFrame(pairs, "src long, dst long")
    one = {(r["node"], r["component"]) for r in components(df).collect()}
    monkeypatch.setattr("commflow.operators.components.ONE_TASK_EDGES", -1)
    assert {(r["node"], r["component"]) for r in components(df).collect()} == one


def test_level_graph_agrees_with_tables():
    g = epsilon.LevelGraph(np.array([1, 2, 5]), np.array([2, 3, 6]), np.array([0.9, 0.8, 0.7]), 2)
    assert g.quality(g.labels(1.5)) == (0.0, 0)
    assert g.quality(g.labels(0.75))[1] == 1 and g.quality(g.labels(0.5))[1] == 2
    assert least_reached(np.array([0, 1]), np.array([1, 2]), 4).tolist() == [0, 0, 0, 3]
    assert math.isclose(g.total, 4.8)


def test_scan_prunes_and_pushes_filters(spark):
    from commflow.plans.relational_queries import scan_events

    plan = scan_events(spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThan(value" in plan and "props" not in plan.split("ReadSchema")[1]


def test_stream_equals_batch(spark, tmp_path):
    from commflow.sources.networks import pairs_within
    from commflow.streaming.feed import SnapshotKeeper

    members = [(t, 0, k % 3, n) for t in range(3) for n in range(12) for k in [n + t]]
    cells = spark.createDataFrame(members, "t int, bucket long, event_type int, node long")
    edges = pairs_within(cells, ["t", "bucket", "event_type"]).checkpoint() if ensure_checkpoint_folder(spark) is None else None
    keeper = SnapshotKeeper(str(tmp_path))
    live = [keeper.add(edges.where(f"t = {t}"), t) for t in range(3)]
    got = {(r["t"], r["src"], r["dst"]): r["sigma_s"] for x in live for r in x.collect()}
    want = smoothing.smooth_similarity(similarity.structural_similarity(edges), nodes_of(edges), 0.8, 0.4).collect()
    assert got == {(r["t"], r["src"], r["dst"]): pytest.approx(r["sigma_s"]) for r in want}
