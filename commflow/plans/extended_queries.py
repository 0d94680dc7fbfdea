"""Further queries: sources and sinks, reachability, small examples, growth of the work, and SQL of searches."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.baselines import methods
from commflow.operators import density, epsilon, lifecycle, links, mapping, similarity, smoothing
from commflow.operators.components import ensure_checkpoint_folder
from commflow.plans import experiment_queries as X
from commflow.plans import method_queries as M
from commflow.plans import sql
from commflow.plans.engine import EvolveParams, clustered, evolve, smoothed
from commflow.sources import networks as N
from commflow.sources import planted as P
from commflow.sources import storage
from commflow.sources.planted_source import PlantedSource
from commflow.sources.tables import read

ALPHA, EPS = sql.ALPHA, sql.EPS
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None, base: str | None = None):
    """Register a function and its SQL, alone or over a chain of CTEs."""

    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = sql.run(oracle, base) if base else oracle
        return f

    return add


def nmi_sql(joint: str) -> str:
    """(t, nmi) of a joint table (t, x, y, n)."""
    h = lambda group: f"SELECT t, -sum(n / s * ln(n / s)) AS h FROM (SELECT t, {group}, sum(n) AS n FROM {joint} GROUP BY ALL) JOIN (SELECT t, sum(n) AS s FROM {joint} GROUP BY t) USING (t) GROUP BY t"
    return f"(SELECT t, CASE WHEN a.h + b.h < 1e-12 THEN 1.0 ELSE 2 * greatest(0, a.h + b.h - c.h) / (a.h + b.h) END AS nmi FROM ({h('x')}) a JOIN ({h('y')}) b USING (t) JOIN ({h('x, y')}) c USING (t))"


def sweep_sql(levels: str) -> str:
    """CTEs from smooth and levels(t, k, eps) to curve(t, k, eps, q, n_clusters); two near nodes make a core."""
    return f""",
levels AS ({levels}),
near_at AS (SELECT s.t, k, src AS x, dst AS y FROM smooth s JOIN levels l ON l.t = s.t AND sigma_s >= eps),
ways_at AS (SELECT t, k, x, y FROM near_at UNION ALL SELECT t, k, y, x FROM near_at),
reach_at AS (SELECT t, k, x, y FROM ways_at UNION SELECT r.t, r.k, r.x, n.y FROM reach_at r JOIN ways_at n ON n.t = r.t AND n.k = r.k AND n.x = r.y),
group_at AS (SELECT t, k, min(y) AS c, x AS node FROM reach_at GROUP BY t, k, x),
whole AS (SELECT t, 2 * sum(sigma_s) AS ts FROM smooth GROUP BY t),
strength AS (SELECT g.t, g.k, g.c, sum(w) AS s FROM (SELECT t, unnest([src, dst]) AS node, sigma_s AS w FROM smooth) x JOIN group_at g ON g.t = x.t AND g.node = x.node GROUP BY ALL),
inner_at AS (SELECT e.t, a.k, a.c, 2 * sum(e.sigma_s) AS s FROM smooth e JOIN group_at a ON a.t = e.t AND a.node = e.src JOIN group_at b ON b.t = e.t AND b.k = a.k AND b.node = e.dst AND a.c = b.c GROUP BY ALL),
scored AS (SELECT s.t, s.k, sum(coalesce(i.s, 0) / ts - (s.s / ts) ** 2) AS q, count(*)::BIGINT AS n FROM strength s LEFT JOIN inner_at i USING (t, k, c) JOIN whole USING (t) GROUP BY ALL),
curve AS (SELECT l.t, l.k, l.eps, coalesce(q, 0) AS q, coalesce(n, 0) AS n_clusters FROM levels l LEFT JOIN scored USING (t, k))"""


# --- searches, in SQL: the curve around the seed and the walk along its better side
_CLIMB = f"""WITH RECURSIVE {sql.smooth(1.0, EPS)},
seeds AS (SELECT t, quantile_cont(v, 0.5) AS seed FROM (SELECT t, node, max(sigma_s) AS v FROM (SELECT t, unnest([src, dst]) AS node, sigma_s FROM smooth) GROUP BY t, node) GROUP BY t)
{sweep_sql("SELECT t, k, round(seed + k * 0.02, 9) AS eps FROM seeds, (SELECT unnest(range(-50, 51)) AS k) WHERE k BETWEEN -1 AND 1 OR (seed + k * 0.02 > 0 AND seed + k * 0.02 < 1.02)")},
chosen AS (SELECT t, CASE WHEN max(q) FILTER (k = 1) >= max(q) FILTER (k = -1) THEN 1 ELSE -1 END AS side FROM curve GROUP BY t),
along AS (SELECT c.t, c.k * side AS j, side, eps, q, n_clusters, q > lag(q) OVER (PARTITION BY c.t ORDER BY c.k * side) + 1e-12 AS rises FROM curve c JOIN chosen s ON s.t = c.t WHERE c.k * side >= 0),
last AS (SELECT t, coalesce(min(j) FILTER (j > 0 AND NOT rises), max(j) + 1) AS e FROM along GROUP BY t)
"""
ORACLES["eps_hillclimb"] = _CLIMB + "SELECT t, round(eps, 6) AS eps, round(q, 6) AS q, n_clusters, j AS moves FROM along JOIN last USING (t) WHERE j = e - 1"
ORACLES["eps_trace"] = _CLIMB + """SELECT t, (j * side)::INT AS level, round(eps, 6) AS eps, round(q, 6) AS q, n_clusters, CASE WHEN j = 0 THEN 'seed' WHEN NOT rises THEN 'stop' WHEN side > 0 THEN 'up' ELSE 'down' END AS move FROM along JOIN last USING (t) WHERE j <= e
UNION ALL SELECT c.t, c.k::INT, round(eps, 6), round(q, 6), n_clusters, 'probe' FROM curve c JOIN chosen s ON s.t = c.t AND c.k = -side"""
_LEAGUE = "WITH RECURSIVE edges AS (" + X.ORACLES["planted_league_edges"] + "), nodes AS (SELECT DISTINCT t, unnest([src, dst]) AS node FROM edges)" + sql._SIM + ", smooth AS (SELECT t, src, dst, round(sigma_raw, 9) AS sigma_s FROM sim)"
ORACLES["league_sweep"] = _LEAGUE + sweep_sql("SELECT 0 AS t, k, round(k * 0.02, 2) AS eps FROM (SELECT unnest(range(51)) AS k)") + " SELECT t, eps, round(q, 6) AS q, n_clusters FROM curve"


@query()
def eps_ladder(spark, d):
    """The climb by rounds over the whole table, as for snapshots too large for a task."""
    s = M.Base(spark, d, alpha=1.0).smooth().checkpoint()
    return epsilon.best_eps(epsilon.search_eps(s, one_task=0)).select("t", M.r6("eps"), M.r6("q"), "n_clusters", "moves")


ORACLES["eps_ladder"] = ORACLES["eps_hillclimb"]


@query(f"SELECT t, round(quantile_cont(v, 0.5), 6) AS eps FROM (SELECT t, node, max(sigma_s) AS v FROM (SELECT t, unnest([src, dst]) AS node, sigma_s FROM smooth) GROUP BY t, node) WHERE {X._COIN.format('1, node')} < 0.1 GROUP BY t", "smooth")
def eps_seed_sample(spark, d):
    """The seed from a tenth of the nodes."""
    return epsilon.seed_eps(M.Base(spark, d).smooth(), 2, rate=0.1).withColumn("eps", M.r6("eps"))


# --- links, reachability, chains
@query("SELECT t, node AS v, node AS w, 1 + (SELECT count(*) FROM ce WHERE ce.t = cn.t AND (src = node OR dst = node)) AS score FROM cn UNION ALL SELECT t, src, dst, 1 FROM ce UNION ALL SELECT t, dst, src, 1 FROM ce", "links")
def links_scored(spark, d):
    b = M.Base(spark, d)
    return links.links(b.edges, b.nodes, "edge", score="count")


@query(", walked AS (SELECT t, min(x) AS start, min(x) AS node FROM core GROUP BY t UNION SELECT r.t, r.start, n.y FROM walked r JOIN core c ON c.t = r.t AND c.x = r.node JOIN near n ON n.t = r.t AND n.x = r.node) SELECT t, start, node FROM walked", "clusters3")
def reachable_from(spark, d):
    """Everything reachable from the smallest core of each snapshot, three near nodes to a core."""
    s = M.Base(spark, d, mu=3).smooth().checkpoint()
    start = density.core_nodes(s, EPS, 3).groupBy("t").agg(F.min("node").alias("start"))
    return density.reachable_from(s, EPS, 3, start)


@query(M._CHAIN + "SELECT t0 || ':' || c0 AS community_id, count(*) AS length FROM chain GROUP BY t0, c0")
def chain_recursive(spark, d):
    """Lengths of communities by a recursive query."""
    b = M.Base(spark, d)
    c = b.clusters()
    best = M._mutual(b, c).select("t", "c_prev", "c_cur").checkpoint()
    best.createOrReplaceTempView("cf_best")
    heads = c.select("t", "cluster_id").distinct().join(best.select("t", F.col("c_cur").alias("cluster_id")), ["t", "cluster_id"], "left_anti").checkpoint()
    heads.createOrReplaceTempView("cf_heads")
    return spark.sql(
        """WITH RECURSIVE chain(t, cluster_id, t0, c0) AS (SELECT t, cluster_id, t, cluster_id FROM cf_heads
        UNION ALL SELECT b.t, b.c_cur, c.t0, c.c0 FROM chain c JOIN cf_best b ON b.t = c.t + 1 AND b.c_prev = c.cluster_id)
        SELECT concat(t0, ':', c0) AS community_id, count(*) AS length FROM chain GROUP BY t0, c0"""
    )


_DENSITY = "cd AS (SELECT s.t, s.cluster_id, 2 * coalesce(m, 0) / (n * (n - 1)) AS density FROM size s LEFT JOIN (SELECT e.t, a.cluster_id, count(*) AS m FROM edges e JOIN clusters a ON a.t = e.t AND a.node = e.src JOIN clusters b ON b.t = e.t AND b.node = e.dst AND a.cluster_id = b.cluster_id GROUP BY ALL) USING (t, cluster_id))"
ORACLES["chain_quality"] = M._CHAIN + f""", {_DENSITY}
SELECT c.t0 || ':' || c.c0 AS community_id, count(*) AS length, round(min(d.density), 6) AS min_density, round(avg(d.density), 6) AS mean_density, round(min(l.density), 6) AS min_links, round(avg(l.density), 6) AS mean_links,
    coalesce(min(d.density), 1) = 1 AND coalesce(min(l.density), 1) = 1 AS is_clique_chain
FROM chain c JOIN cd d ON d.t = c.t AND d.cluster_id = c.cluster_id LEFT JOIN chain p ON p.t0 = c.t0 AND p.c0 = c.c0 AND p.t = c.t - 1 LEFT JOIN dens l ON l.t = c.t AND l.c_prev = p.cluster_id AND l.c_cur = c.cluster_id
GROUP BY c.t0, c.c0"""
_STAGES = M._CHAIN + """, staged AS (SELECT t, 'evolving' AS stage FROM best
UNION ALL SELECT k.t + 1, 'dissolving' FROM (SELECT DISTINCT t, cluster_id FROM clusters WHERE t < (SELECT max(t) FROM clusters)) k ANTI JOIN best b ON b.t = k.t + 1 AND b.c_prev = k.cluster_id
UNION ALL SELECT k.t, 'forming' FROM (SELECT DISTINCT t, cluster_id FROM clusters WHERE t > (SELECT min(t) FROM clusters)) k ANTI JOIN best b ON b.t = k.t AND b.c_cur = k.cluster_id)
"""


@query(_STAGES + "SELECT t, stage, grouping_id(t, stage)::BIGINT AS gid, count(*) AS n FROM staged GROUP BY CUBE (t, stage)")
def stage_cube(spark, d):
    """Stages by step and kind, with all sums."""
    b = M.Base(spark, d)
    c = b.clusters()
    return lifecycle.stages(M._mutual(b, c), c).cube("t", "stage").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"))


ORACLES["clustering_cost"] = sql.run(f""",
near0 AS (SELECT t, src AS x, dst AS y FROM sim WHERE round(sigma_raw, 9) >= {EPS} UNION ALL SELECT t, dst, src FROM sim WHERE round(sigma_raw, 9) >= {EPS}),
reach0 AS (SELECT t, x, y FROM near0 UNION SELECT r.t, r.x, n.y FROM reach0 r JOIN near0 n ON n.t = r.t AND n.x = r.y),
g AS (SELECT n.t, n.node, coalesce(c.cluster_id::VARCHAR, 'n' || n.node) AS g FROM nodes n LEFT JOIN clusters c ON c.t = n.t AND c.node = n.node),
o AS (SELECT n.t, n.node, coalesce(c.c::VARCHAR, 'n' || n.node) AS g FROM nodes n LEFT JOIN (SELECT t, x, min(y) AS c FROM reach0 GROUP BY t, x) c ON c.t = n.t AND c.x = n.node),
j1 AS (SELECT g.t, g.g AS x, o.g AS y, count(*) AS n FROM g JOIN o ON o.t = g.t AND o.node = g.node GROUP BY ALL),
j2 AS (SELECT a.t, a.g AS x, b.g AS y, count(*) AS n FROM g a JOIN g b ON b.t = a.t - 1 AND b.node = a.node GROUP BY ALL)
SELECT a.t, round(1 - a.nmi, 6) AS snapshot_cost, round(1 - b.nmi, 6) AS temporal_cost, round({ALPHA} * (1 - a.nmi) + (1 - {ALPHA}) * (1 - b.nmi), 6) AS cost FROM {nmi_sql('j1')} a JOIN {nmi_sql('j2')} b USING (t)""", "clusters")
ORACLES["pair_scores_planted"] = X._FIX + """, j AS (SELECT a.t, a.community AS x, b.community AS y, count(*) AS n FROM now a JOIN now b ON b.t = a.t + 1 AND b.node = a.node GROUP BY ALL),
k AS (SELECT t, sum(n * (n - 1) / 2) AS tp, sum(n) AS s FROM j GROUP BY t), px AS (SELECT t, sum(m * (m - 1) / 2) AS px FROM (SELECT t, x, sum(n) AS m FROM j GROUP BY ALL) GROUP BY t),
py AS (SELECT t, sum(m * (m - 1) / 2) AS py FROM (SELECT t, y, sum(n) AS m FROM j GROUP BY ALL) GROUP BY t), pure AS (SELECT t, sum(m) AS pure FROM (SELECT t, x, max(n) AS m FROM j GROUP BY ALL) GROUP BY t)
SELECT t, round(tp / px, 6) AS "precision", round(tp / py, 6) AS recall, round(2 * tp / (px + py), 6) AS f1, round((tp - px * py / (s * (s - 1) / 2)) / ((px + py) / 2 - px * py / (s * (s - 1) / 2)), 6) AS rand_adjusted, round(pure / s, 6) AS purity
FROM k JOIN px USING (t) JOIN py USING (t) JOIN pure USING (t)"""


# --- smoothing
@query(f"SELECT n.t, round(sum({ALPHA} * abs(n.sigma_raw - v) + (1 - {ALPHA}) * abs(n.prev - v)), 6) AS cost FROM (SELECT n.t, n.sigma_raw, p.sigma_raw AS prev, {ALPHA} * (n.sigma_raw - p.sigma_raw) + p.sigma_raw AS v FROM sim n JOIN sim p ON p.t = n.t - 1 AND p.src = n.src AND p.dst = n.dst) n GROUP BY n.t", "sim")
def pair_cost_total(spark, d):
    """What the blend costs over all pairs of adjacent snapshots."""
    s = M.Base(spark, d).sim().checkpoint()
    pairs = s.join(s.select((F.col("t") + 1).cast("int").alias("t"), "src", "dst", F.col("sigma_raw").alias("prev")), ["t", "src", "dst"])
    now, before = F.col("sigma_raw"), F.col("prev")
    return pairs.groupBy("t").agg(F.round(F.sum(smoothing.pair_cost(now, before, smoothing.blend(now, before, ALPHA), ALPHA)), 6).alias("cost"))


@query(f""",
pairs AS (SELECT DISTINCT src, dst FROM sim),
kept AS (SELECT t, src, dst, sigma_raw AS v FROM sim WHERE t = (SELECT min(t) FROM sim)
    UNION ALL SELECT s.t + 1, q.src, q.dst, coalesce(p.v, CASE WHEN a.node IS NOT NULL AND b.node IS NOT NULL THEN 0 ELSE {EPS} - 0.01 END)
    FROM (SELECT DISTINCT t FROM kept) s, pairs q LEFT JOIN kept p ON p.src = q.src AND p.dst = q.dst AND p.t = s.t LEFT JOIN sim e ON e.t = s.t + 1 AND e.src = q.src AND e.dst = q.dst
    JOIN nodes n1 ON n1.t = s.t + 1 AND n1.node = q.src JOIN nodes n2 ON n2.t = s.t + 1 AND n2.node = q.dst LEFT JOIN nodes a ON a.t = s.t AND a.node = q.src LEFT JOIN nodes b ON b.t = s.t AND b.node = q.dst
    WHERE e.src IS NOT NULL OR p.src IS NOT NULL)
SELECT t, src, dst, round(v, 9) AS sigma_s FROM kept""", "sim")
def smooth_alpha0_carry(spark, d):
    """Nothing but the past: every pair keeps its first value as long as both its nodes stay."""
    b = M.Base(spark, d)
    sim = smoothing.carried_pairs(b.sim(), b.nodes)
    return smoothing.smooth_similarity(sim, b.nodes, 0.0, EPS).select("t", "src", "dst", "sigma_s")


@query(" UNION ALL ".join(f"SELECT * FROM (WITH RECURSIVE {sql.smooth(a, 0.7)}{sql.CLUSTERS2.format(eps=0.7)} SELECT {a}::DOUBLE AS alpha, t, cluster_id, count(*) AS n FROM clusters GROUP BY t, cluster_id)" for a in (0.8, 0.2)))
def example_forming(spark, d):
    """How large new groups of users are at once when the present weighs .8, and at .2."""
    ensure_checkpoint_folder(spark)
    edges = N.user_coactivity(spark, d).checkpoint()
    out = None
    for alpha in (0.8, 0.2):
        rows = clustered(edges, EvolveParams(alpha=alpha, eps=0.7))[-1].groupBy("t", "cluster_id").agg(F.count("*").alias("n")).withColumn("alpha", F.lit(alpha))
        out = rows if out is None else out.unionByName(rows)
    return out


# --- mapping, other clusterers, growth
@query()
def greedy_map_skip(spark, d):
    """Mapped pairs when a losing cell is left out instead of ending the step."""
    b = M.Base(spark, d)
    return mapping.greedy_skip(b.units(b.clusters()).checkpoint()).withColumns({"unit_mi": M.r6("unit_mi"), "mi_gain": M.r6("mi_gain")})


@query()
def stages_planted(spark, d):
    """Stages on the network whose true communities come and go, thresholds searched."""
    ensure_checkpoint_folder(spark)
    truth = P.variable_truth(spark, d)
    return evolve(P.variable_edges(truth, 3).checkpoint(), EvolveParams(), truth.select("t", "node")).stages


@query()
def label_propagation_users(spark, d):
    """Another clusterer on the smoothed similarities, mapped as usual."""
    b = M.Base(spark, d)
    return evolve(b.edges, EvolveParams(eps=EPS), b.nodes, clusterer=methods.label_propagation).clusters.groupBy("t").agg(F.count_distinct("cluster_id").alias("n_clusters"), F.count("*").alias("n_nodes"))


def wedge_count(edges: DataFrame) -> DataFrame:
    """(t, wedges): pairs of edges that the similarity looks at."""
    deg = similarity.degrees(edges)
    at = lambda e: deg.select("t", F.col("node").alias(e), F.col("degree").alias(f"d_{e}"))
    low = F.when(F.struct("d_src", "src") < F.struct("d_dst", "dst"), F.col("src")).otherwise(F.col("dst"))
    out = edges.join(at("src"), ["t", "src"]).join(at("dst"), ["t", "dst"]).groupBy("t", low.alias("low")).agg(F.count("*").alias("m"))
    return out.groupBy("t").agg(F.sum(F.col("m") * (F.col("m") - 1) / 2).cast("long").alias("wedges"))


@query()
def scaling_planted(spark, d):
    """Work over network size: nodes, edges, wedges and levels looked at, and how often either method visits an edge."""
    ensure_checkpoint_folder(spark)
    out = None
    for scale in (1, 2, 4, 8):
        truth = P.variable_truth(spark, d, scale)
        edges = P.variable_edges_in(truth, 3).checkpoint()
        size = edges.groupBy("t").agg(F.count("*").alias("n_edges")).join(N.nodes_of(edges).groupBy("t").agg(F.count("*").alias("n_nodes")), "t").join(wedge_count(edges), "t")
        trace = smoothed(edges, truth.select("t", "node"), EvolveParams())[2].groupBy("t").agg(F.count("*").alias("levels"))
        rows = size.join(trace, "t").agg(F.sum("n_nodes").alias("n_nodes"), F.sum("n_edges").alias("n_edges"), F.sum("wedges").alias("wedges"), F.sum("levels").alias("levels"), F.sum(F.col("n_edges") * F.col("levels")).alias("edge_visits"))
        rows = rows.select(F.lit(scale).alias("scale"), "*", (600 * 4 * scale * F.col("n_edges")).alias("edge_visits_soft_factor"))
        out = rows if out is None else out.unionByName(rows)
    return out


@query("""SELECT y AS t, (SELECT count(DISTINCT node) FROM nodes WHERE nodes.t <= y) AS n_nodes, (SELECT count(DISTINCT (src, dst)) FROM edges WHERE edges.t <= y) AS n_edges FROM (SELECT unnest(range(7))::INT AS y)""", "parts")
def scaling_parts(spark, d):
    """The co-purchase network as years add up: edges outgrow nodes."""
    first = N.part_copurchase(spark, d).groupBy("src", "dst").agg(F.min("t").alias("t0")).checkpoint()
    nodes = first.select(F.explode(F.array("src", "dst")).alias("node"), "t0").groupBy("node").agg(F.min("t0").alias("t0"))
    years = spark.range(7).select(F.col("id").cast("int").alias("t"))
    sums = lambda rows, name: years.join(rows.groupBy("t0").count(), F.col("t0") <= F.col("t")).groupBy("t").agg(F.sum("count").alias(name))
    return sums(nodes, "n_nodes").join(sums(first, "n_edges"), "t")


# --- sources, sinks, functions
@query("SELECT t, src, dst, weight FROM edges", "edges")
def edges_json_roundtrip(spark, d):
    return storage.roundtrip(N.user_coactivity(spark, d), "json")


@query("SELECT t, src, dst, weight FROM edges", "edges")
def edges_orc_roundtrip(spark, d):
    return storage.roundtrip(N.user_coactivity(spark, d), "orc")


@query("SELECT t, src, dst FROM edges", "edges")
def edges_text_roundtrip(spark, d):
    return storage.text_roundtrip(N.user_coactivity(spark, d))


@query("SELECT t, src, dst, CASE WHEN t = 0 THEN weight + 1 ELSE weight END AS weight FROM edges", "edges")
def edges_partitioned_sink(spark, d):
    """Snapshots in folders of their own; writing one again replaces that one alone."""
    edges = N.user_coactivity(spark, d)
    path = storage.fresh_path(spark, "edges-by-t")
    storage.write_snapshots(edges, path)
    storage.write_snapshots(edges.where("t = 0").withColumn("weight", F.col("weight") + 1), path)
    return spark.read.schema("src long, dst long, weight double, t int").parquet(path)


@query(f"SELECT t::INT AS t, a.c_custkey AS src, b.c_custkey AS dst, a.c_nationkey AS src_nation, b.c_nationkey AS dst_nation FROM range(3) s(t), customer a, customer b WHERE a.c_custkey < 64 AND b.c_custkey < 64 AND a.c_custkey < b.c_custkey AND {X._COIN.format('5, t, a.c_custkey, b.c_custkey')} < CASE WHEN a.c_custkey % 4 = b.c_custkey % 4 THEN 0.5 ELSE 0.02 END")
def planted_source_edges(spark, d):
    """A planted network of customers read through a data source, a partition for each snapshot, with their nations."""
    spark.dataSource.register(PlantedSource)
    edges = spark.read.format("planted_network").options(nodes=64, groups=4, steps=3, p_in=0.5, p_out=0.02, seed=5).load()
    at = lambda e: read(spark, d, "customer").select(F.col("c_custkey").alias(e), F.col("c_nationkey").alias(f"{e}_nation"))
    return edges.join(at("src"), "src").join(at("dst"), "dst").select("t", "src", "dst", "src_nation", "dst_nation")


@query("SELECT t, count(DISTINCT cluster_id) AS n_clusters, count(*) AS n_nodes FROM clusters GROUP BY t", "clusters")
def sql_view_clusters(spark, d):
    M.Base(spark, d).clusters().createOrReplaceTempView("cf_view")
    return spark.sql("SELECT t, count(DISTINCT cluster_id) AS n_clusters, count(*) AS n_nodes FROM cf_view GROUP BY t")


@query(X.ORACLES["example_unit_mi"])
def unit_mi_function(spark, d):
    """The unit information of orders as a SQL function."""
    cells, margins, total = X.order_links(spark, d)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION link_unit_mi(n BIGINT, p BIGINT, q BIGINT, s BIGINT) RETURNS DOUBLE RETURN n / s * ln(s * n / (p * q))")
    for name, frame in (("cf_cells", cells), ("cf_margins", margins), ("cf_total", total)):
        frame.createOrReplaceTempView(name)
    return spark.sql(
        """SELECT c.t, c_prev, c_cur, round(link_unit_mi(c.links, p.links, q.links, s.links), 6) AS unit_mi FROM cf_cells c JOIN cf_margins p ON p.t = c.t AND p.side = 'prev' AND p.cluster_id = c_prev
        JOIN cf_margins q ON q.t = c.t AND q.side = 'cur' AND q.cluster_id = c_cur JOIN cf_total s ON s.t = c.t"""
    )


_RUNS = "SELECT src, dst, min(t) AS t0, max(t) AS t1 FROM (SELECT t, src, dst, t - row_number() OVER (PARTITION BY src, dst ORDER BY t) AS island FROM edges) GROUP BY src, dst, island"


@query(f", runs AS ({_RUNS}) SELECT a.src, a.dst, a.t0, a.t1, count(*) AS n_overlap FROM runs a JOIN runs b ON b.src = a.src AND b.dst <> a.dst AND b.t0 <= a.t1 AND a.t0 <= b.t1 GROUP BY ALL", "edges")
def edge_lifetime_overlap(spark, d):
    """For each life of an edge, the lives of other edges of its smaller node that it overlaps."""
    edges = N.user_coactivity(spark, d)
    island = F.col("t") - F.row_number().over(Window.partitionBy("src", "dst").orderBy("t"))
    runs = edges.withColumn("island", island).groupBy("src", "dst", "island").agg(F.min("t").alias("t0"), F.max("t").alias("t1")).drop("island").checkpoint()
    other = runs.select("src", F.col("dst").alias("dst2"), F.col("t0").alias("u0"), F.col("t1").alias("u1"))
    return runs.join(other, "src").where("dst2 <> dst AND u0 <= t1 AND t0 <= u1").groupBy("src", "dst", "t0", "t1").agg(F.count("*").alias("n_overlap"))


@query("SELECT user_id, cardinality(m)::INT AS n_types, list_sum(map_values(m))::BIGINT AS n_events, len(list_filter(map_values(m), lambda x: x >= 2))::INT AS n_frequent FROM (SELECT user_id, map_from_entries(list((event_type, n))) AS m FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id)")
def fn_map(spark, d):
    counts = read(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    total = F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x)
    return m.select("user_id", F.size("m").alias("n_types"), total.alias("n_events"), F.size(F.map_filter("m", lambda k, v: v >= 2)).alias("n_frequent"))
