"""Queries of the methods on the user network and the part network, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.functions import measures
from commflow.operators import density, epsilon, lifecycle, links, mapping, modularity, similarity, smoothing
from commflow.operators.components import ensure_checkpoint_folder
from commflow.plans import sql
from commflow.plans.engine import EvolveParams, evolve
from commflow.sources import networks as N

ALPHA, EPS = sql.ALPHA, sql.EPS
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None, base: str = "clusters"):
    """Register a function as a query, with its select over a chain of CTEs."""

    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = sql.run(oracle, base)
        return f

    return add


def r6(c: str) -> F.Column:
    """Rounded for comparison between engines."""
    return F.round(c, 6).alias(c)


class Base:
    """The user network at fixed parameters, step by step."""

    def __init__(self, spark, d, alpha: float = ALPHA, eps: float = EPS, mu: int = 2):
        ensure_checkpoint_folder(spark)
        self.edges = N.user_coactivity(spark, d).checkpoint()
        self.nodes = N.nodes_of(self.edges)
        self.alpha, self.eps, self.mu = alpha, eps, mu

    def sim(self) -> DataFrame:
        return similarity.structural_similarity(self.edges)

    def smooth(self, **kw) -> DataFrame:
        return smoothing.smooth_similarity(self.sim(), self.nodes, self.alpha, self.eps, **kw)

    def clusters(self) -> DataFrame:
        return density.density_clusters(self.smooth(), self.eps, self.mu).checkpoint()

    def units(self, c: DataFrame) -> DataFrame:
        return mapping.unit_mi(links.link_cells(c, self.edges), links.link_margins(c, self.edges, self.nodes), links.link_total(self.edges, self.nodes))

    def dense(self, c: DataFrame) -> DataFrame:
        return links.link_density(links.link_cells(c, self.edges), c)


@query()
def stages_flagship(spark, d):
    """Stages of every community of the user network, thresholds searched."""
    return evolve(N.user_coactivity(spark, d), EvolveParams()).stages


@query("SELECT t, bucket, event_type, node FROM cells", "cells")
def snapshot_id(spark, d):
    return N.user_cells(spark, d)


@query("SELECT t, src, dst, weight FROM edges", "edges")
def user_pairs(spark, d):
    return N.user_coactivity(spark, d)


@query("SELECT t, src, dst, weight FROM edges", "parts")
def part_pairs(spark, d):
    return N.part_copurchase(spark, d)


ORACLES_SUPPLIER = sql.PARTS.replace("l_partkey", "l_suppkey")


@query()
def supplier_pairs(spark, d):
    return N.supplier_cosupply(spark, d)


ORACLES["supplier_pairs"] = f"WITH {ORACLES_SUPPLIER} SELECT t, src, dst, weight FROM edges WHERE weight >= 6"


@query()
def customer_pairs(spark, d):
    return N.customer_copart(spark, d)


ORACLES["customer_pairs"] = """WITH m AS (SELECT DISTINCT ((year(o_orderdate) - 1995) * 4 + quarter(o_orderdate) - 1)::INT AS t, l_partkey, o_custkey AS node FROM orders JOIN lineitem ON o_orderkey = l_orderkey)
SELECT a.t, a.node AS src, b.node AS dst, count(*)::DOUBLE AS weight FROM m a JOIN m b ON a.t = b.t AND a.l_partkey = b.l_partkey AND a.node < b.node GROUP BY ALL"""


@query()
def doc_nearcopy_edges(spark, d):
    return N.doc_nearcopy(spark, d)


ORACLES["doc_nearcopy_edges"] = """WITH l AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) > 30),
s AS (SELECT line, count(*) AS n, min(doc_id) AS first FROM l GROUP BY line HAVING count(*) > 1),
p AS (SELECT a.doc_id AS src, b.doc_id AS dst FROM l a JOIN s USING (line) JOIN l b ON a.line = b.line AND a.doc_id < b.doc_id WHERE n <= 50 OR a.doc_id = first)
SELECT 0 AS t, src, dst, count(*)::DOUBLE AS weight FROM p GROUP BY ALL"""


@query()
def vector_knn_edges(spark, d):
    return N.vector_knn(spark, d)


ORACLES["vector_knn_edges"] = """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings),
p AS (SELECT a.vec_id AS a, b.vec_id AS b, round(list_dot_product(a.v, b.v) / (sqrt(list_dot_product(a.v, a.v)) * sqrt(list_dot_product(b.v, b.v))), 6) AS c FROM v a JOIN v b ON a.vec_id <> b.vec_id),
k AS (SELECT a, b, c FROM p QUALIFY row_number() OVER (PARTITION BY a ORDER BY c DESC, b) <= 8)
SELECT DISTINCT 0 AS t, least(a, b) AS src, greatest(a, b) AS dst, c AS weight FROM k"""


@query("SELECT t, count(DISTINCT node) AS n_nodes, any_value(m) AS n_edges, round(any_value(m) * 2 / count(DISTINCT node), 6) AS mean_degree FROM nodes JOIN (SELECT t, count(*) AS m FROM edges GROUP BY t) USING (t) GROUP BY t", "edges")
def snapshot_stats(spark, d):
    b = Base(spark, d)
    m = b.edges.groupBy("t").agg(F.count("*").alias("n_edges"))
    return b.nodes.groupBy("t").agg(F.count("*").alias("n_nodes")).join(m, "t").withColumn("mean_degree", F.round(2 * F.col("n_edges") / F.col("n_nodes"), 6))


@query("SELECT t, degree, count(*) AS n FROM deg GROUP BY ALL", "sim")
def degree_distribution(spark, d):
    return similarity.degrees(N.user_coactivity(spark, d)).groupBy("t", "degree").agg(F.count("*").alias("n"))


@query("SELECT t, node, degree FROM deg", "sim")
def adjacency_degree(spark, d):
    return similarity.adjacency(N.user_coactivity(spark, d)).groupBy("t", "node").agg(F.count("*").alias("degree"))


@query("SELECT round(regr_slope(ln(m), ln(n)), 6) AS exponent FROM (SELECT k.t, count(DISTINCT (e.src, e.dst)) AS m FROM edges e JOIN (SELECT DISTINCT t FROM edges) k ON e.t <= k.t GROUP BY k.t) JOIN (SELECT k.t, count(DISTINCT node) AS n FROM nodes n JOIN (SELECT DISTINCT t FROM edges) k ON n.t <= k.t GROUP BY k.t) USING (t)", "parts")
def densification(spark, d):
    """How edges grow with nodes as years add up."""
    e = N.part_copurchase(spark, d)
    first_e = e.groupBy("src", "dst").agg(F.min("t").alias("t")).groupBy("t").agg(F.count("*").alias("m"))
    first_n = N.nodes_of(e).groupBy("node").agg(F.min("t").alias("t")).groupBy("t").agg(F.count("*").alias("n"))
    w = Window.orderBy("t")  # one row a snapshot
    return first_e.join(first_n, "t", "left").na.fill(0).select(F.sum("m").over(w).alias("m"), F.sum("n").over(w).alias("n")).agg(F.round(F.regr_slope(F.ln("m"), F.ln("n")), 6).alias("exponent"))


@query("SELECT t, src, dst, common, deg_src, deg_dst, round(sigma_raw, 6) AS sigma_raw FROM sim", "sim")
def sigma_events(spark, d):
    return Base(spark, d).sim().withColumn("sigma_raw", r6("sigma_raw"))


@query("SELECT t, src, dst, common, deg_src, deg_dst, round(sigma_raw, 6) AS sigma_raw FROM sim", "sim_parts")
def sigma_parts(spark, d):
    return similarity.structural_similarity(N.part_copurchase(spark, d)).withColumn("sigma_raw", r6("sigma_raw"))


@query("SELECT t, src, dst, round(common / (deg_src + deg_dst - common), 6) AS sigma_raw FROM sim", "sim")
def sigma_jaccard(spark, d):
    return similarity.structural_similarity(N.user_coactivity(spark, d), "jaccard").select("t", "src", "dst", r6("sigma_raw"))


@query("SELECT t, src, dst, round(common / least(deg_src, deg_dst), 6) AS sigma_raw FROM sim", "sim")
def sigma_overlap(spark, d):
    return similarity.structural_similarity(N.user_coactivity(spark, d), "overlap").select("t", "src", "dst", r6("sigma_raw"))


@query("""SELECT e.t, e.src, e.dst, round(sum(a.w * b.w) / (any_value(p.n) * any_value(q.n)), 6) AS sigma_raw FROM edges e JOIN ww a ON a.t = e.t AND a.node = e.src JOIN ww b ON b.t = e.t AND b.node = e.dst AND b.nbr = a.nbr
    JOIN nw p ON p.t = e.t AND p.node = e.src JOIN nw q ON q.t = e.t AND q.node = e.dst GROUP BY ALL""", "edges")
def sigma_weighted(spark, d):
    return similarity.weighted_similarity(N.user_coactivity(spark, d)).select("t", "src", "dst", r6("sigma_raw"))


ORACLES["sigma_weighted"] = ORACLES["sigma_weighted"].replace("\nSELECT e.t", """,
w0 AS (SELECT t, src AS node, dst AS nbr, weight AS w FROM edges UNION ALL SELECT t, dst, src, weight FROM edges),
ww AS (SELECT * FROM w0 UNION ALL SELECT t, node, node, max(w) FROM w0 GROUP BY t, node),
nw AS (SELECT t, node, sqrt(sum(w * w)) AS n FROM ww GROUP BY t, node)
SELECT e.t""", 1)


@query("SELECT t, src, dst, round(sigma_raw, 6) AS sigma_raw FROM sim", "sim")
def sigma_array_form(spark, d):
    """The same similarity on arrays of neighbours, for bounded degrees."""
    e = N.user_coactivity(spark, d).select("t", "src", "dst")
    nb = similarity.adjacency(e).groupBy("t", "node").agg(F.collect_list("nbr").alias("nb"))
    at = lambda end, c: nb.select("t", F.col("node").alias(end), F.col("nb").alias(c))
    rows = e.join(at("src", "a"), ["t", "src"]).join(at("dst", "b"), ["t", "dst"])
    return rows.select("t", "src", "dst", F.round(F.size(F.array_intersect("a", "b")) / F.sqrt(F.size("a") * F.size("b")), 6).alias("sigma_raw"))


@query("SELECT e.t, e.src, e.dst FROM edges e SEMI JOIN edges p ON p.t = e.t - 1 AND p.src = e.src AND p.dst = e.dst", "edges")
def edges_common(spark, d):
    e = N.user_coactivity(spark, d).select("t", "src", "dst")
    return e.intersect(e.select((F.col("t") + 1).cast("int").alias("t"), "src", "dst"))


@query("SELECT e.t, e.src, e.dst FROM edges e ANTI JOIN edges p ON p.t = e.t - 1 AND p.src = e.src AND p.dst = e.dst WHERE t > 0", "edges")
def edges_new(spark, d):
    e = N.user_coactivity(spark, d).select("t", "src", "dst")
    return e.where("t > 0").exceptAll(e.select((F.col("t") + 1).cast("int").alias("t"), "src", "dst"))


@query("SELECT e.t + 1 AS t, e.src, e.dst FROM edges e ANTI JOIN edges p ON p.t = e.t + 1 AND p.src = e.src AND p.dst = e.dst WHERE e.t < (SELECT max(t) FROM edges)", "edges")
def edges_gone(spark, d):
    e = N.user_coactivity(spark, d).select("t", "src", "dst").cache()
    last = e.agg(F.max("t").alias("last"))
    before = e.select((F.col("t") + 1).cast("int").alias("t"), "src", "dst").crossJoin(F.broadcast(last)).where("t <= last").drop("last")
    return before.subtract(e)


@query("SELECT t, node FROM nodes n WHERE t > 0 AND NOT EXISTS (SELECT 1 FROM nodes p WHERE p.t = n.t - 1 AND p.node = n.node)", "edges")
def attached_nodes(spark, d):
    n = Base(spark, d).nodes
    return n.where("t > 0").join(n.select((F.col("t") + 1).alias("t"), "node"), ["t", "node"], "left_anti")


@query("SELECT t + 1 AS t, node FROM nodes n WHERE t < (SELECT max(t) FROM nodes) AND NOT EXISTS (SELECT 1 FROM nodes p WHERE p.t = n.t + 1 AND p.node = n.node)", "edges")
def detached_nodes(spark, d):
    n = Base(spark, d).nodes
    last = n.agg(F.max("t").alias("last"))
    return n.select((F.col("t") + 1).alias("t"), "node").join(n, ["t", "node"], "left_anti").crossJoin(F.broadcast(last)).where("t <= last").drop("last")


@query("SELECT t, src, dst, run, kind FROM (SELECT t, src, dst, (sum(b) OVER (PARTITION BY src, dst ORDER BY t))::BIGINT AS run, kind FROM (SELECT t, src, dst, kind, (coalesce(lag(t) OVER (PARTITION BY src, dst ORDER BY t), -9) <> t - 1)::INT AS b FROM smooth))", "smooth")
def edge_runs(spark, d):
    b = Base(spark, d)
    return smoothing.classified(b.sim(), b.nodes).select("t", "src", "dst", "run", "kind")


def _smooth_query(name: str, alpha: float, **kw):
    def f(spark, d):
        b = Base(spark, d, alpha)
        return b.smooth(**kw).select("t", "src", "dst", "kind", F.round("sigma_s", 6).alias("sigma_s"))

    QUERIES[name] = f
    ORACLES[name] = f"WITH RECURSIVE {sql.smooth(alpha, EPS, prior=kw.get('prior', 'near'), smoother=kw.get('smoother', 'blend'))} SELECT t, src, dst, kind, round(sigma_s, 6) AS sigma_s FROM smooth"


_smooth_query("smooth_fixed_eps", 0.8)
_smooth_query("smooth_alpha1", 1.0)
_smooth_query("smooth_alpha02", 0.2)
_smooth_query("smooth_zero_prior", 0.8, prior="zero")
_smooth_query("smooth_l1", 0.8, smoother="l1")


@query("SELECT t, src, dst, round(sigma_s, 6) AS sigma_s FROM smooth WHERE kind = 'attached'", "smooth")
def smooth_attached(spark, d):
    return Base(spark, d).smooth().where("kind = 'attached'").select("t", "src", "dst", F.round("sigma_s", 6).alias("sigma_s"))


@query("SELECT t, src, dst, round(sigma_s, 6) AS sigma_s FROM smooth", "smooth")
def smooth_long_window(spark, d):
    """The recurrence as one weighted sum over each run."""
    b = Base(spark, d)
    rows = smoothing.classified(b.sim(), b.nodes)
    w = Window.partitionBy("src", "dst", "run").orderBy("t")
    rows = rows.withColumns({"origin": F.first("kind").over(w), "k": F.row_number().over(w)})
    base = F.when(F.col("origin") == "first", F.first("sigma_raw").over(w)).when(F.col("origin") == "attached", F.lit(EPS - 0.01)).otherwise(F.lit(0.0))
    steps = F.col("k") - F.when(F.col("origin") == "first", 1).otherwise(0)
    share = F.when((F.col("origin") == "first") & (F.col("k") == 1), 0.0).otherwise(F.lit(ALPHA) * F.col("sigma_raw"))
    scaled = F.sum(share / F.pow(F.lit(1 - ALPHA), F.col("k"))).over(w) * F.pow(F.lit(1 - ALPHA), F.col("k"))
    return rows.select("t", "src", "dst", F.round(F.pow(F.lit(1 - ALPHA), steps) * base + scaled, 6).alias("sigma_s"))


@query("""SELECT coalesce(n.t, p.t + 1) AS t, coalesce(n.src, p.src) AS src, coalesce(n.dst, p.dst) AS dst, coalesce(p.near, false) AS was_near, coalesce(n.near, false) AS is_near,
    CASE WHEN coalesce(p.near, false) AND coalesce(n.near, false) THEN 1 WHEN coalesce(n.near, false) THEN 2 WHEN coalesce(p.near, false) THEN 3 ELSE 4 END AS case_no
    FROM (SELECT *, round(sigma_raw, 9) >= 0.4 AS near FROM sim) n FULL JOIN (SELECT *, round(sigma_raw, 9) >= 0.4 AS near FROM sim) p ON n.t = p.t + 1 AND n.src = p.src AND n.dst = p.dst
    WHERE coalesce(n.t, p.t + 1) BETWEEN 1 AND (SELECT max(t) FROM sim)""", "sim")
def pair_cases(spark, d):
    return smoothing.pair_cases(Base(spark, d).sim(), EPS)


@query("SELECT n.t, n.src, n.dst, round(0.8 * abs((1 - n.sigma_raw) - (1 - n.v)) + (1 - 0.8) * abs((1 - p.v) - (1 - n.v)), 6) AS cost FROM stored n JOIN stored p ON n.t = p.t + 1 AND n.src = p.src AND n.dst = p.dst", "smooth")
def pair_cost(spark, d):
    s = Base(spark, d).smooth().checkpoint()
    stored = F.col("sigma_s")
    before = s.select((F.col("t") + 1).cast("int").alias("t"), "src", "dst", stored.alias("prev"))
    cost = smoothing.pair_cost(1 - F.col("sigma_raw"), 1 - F.col("prev"), 1 - stored, ALPHA)
    return s.join(before, ["t", "src", "dst"]).select("t", "src", "dst", F.round(cost, 6).alias("cost"))


@query("SELECT t, node, round(sigma_s, 6) AS sigma FROM (SELECT t, unnest([src, dst]) AS node, sigma_s FROM smooth) QUALIFY row_number() OVER (PARTITION BY t, node ORDER BY sigma_s DESC) = 1", "smooth")
def mu_th_similarity(spark, d):
    return epsilon.mu_th_similarity(Base(spark, d).smooth(), 2).withColumn("sigma", r6("sigma"))


@query("SELECT t, round(quantile_cont(sigma_s, 0.5), 6) AS eps FROM (SELECT t, sigma_s FROM (SELECT t, unnest([src, dst]) AS node, sigma_s FROM smooth) QUALIFY row_number() OVER (PARTITION BY t, node ORDER BY sigma_s DESC) = 1) GROUP BY t", "smooth")
def eps_seed(spark, d):
    return epsilon.seed_eps(Base(spark, d).smooth(), 2).withColumn("eps", r6("eps"))


@query("SELECT t, node FROM nodes WHERE ('0x' || substr(md5(concat_ws('|', 1, node)), 1, 8))::BIGINT / 4294967296.0 < 0.1", "edges")
def hash_sample(spark, d):
    from commflow.sources.planted import coin

    return Base(spark, d).nodes.where(coin(F.lit(1), F.col("node")) < 0.1)


@query("SELECT t, x AS node, count(*) + 1 AS n_near FROM near GROUP BY t, x", "clusters")
def core_nodes(spark, d):
    return density.core_nodes(Base(spark, d).smooth(), EPS, 2)


@query("SELECT n.t, n.x AS core, n.y AS node FROM near n JOIN core c ON c.t = n.t AND c.x = n.x", "clusters3")
def direct_reach(spark, d):
    return density.direct_reach(Base(spark, d).smooth(), EPS, 3)


@query("SELECT t, cluster_id, node, role FROM clusters")
def clusters_mu2(spark, d):
    return Base(spark, d).clusters()


@query("SELECT t, cluster_id, node, role FROM clusters", "clusters3")
def clusters_mu3(spark, d):
    return Base(spark, d, mu=3).clusters()


@query("SELECT t, node FROM nodes ANTI JOIN clusters USING (t, node)")
def noise_nodes(spark, d):
    b = Base(spark, d)
    return density.noise_nodes(b.nodes, b.clusters())


@query("SELECT n.t, n.node, count(DISTINCT c.cluster_id) AS n_clusters, CASE WHEN count(DISTINCT c.cluster_id) >= 2 THEN 'hub' ELSE 'outlier' END AS role FROM (SELECT t, node FROM nodes ANTI JOIN clusters USING (t, node)) n LEFT JOIN adj a ON a.t = n.t AND a.node = n.node LEFT JOIN clusters c ON c.t = n.t AND c.node = a.nbr GROUP BY n.t, n.node")
def noise_roles(spark, d):
    b = Base(spark, d)
    return density.noise_roles(b.nodes, b.clusters(), b.edges)


_Q = """SELECT k.t, round(sum(coalesce(i.s, 0) / ts - (k.s / ts) ** 2), 6) AS q, count(*) AS n_clusters FROM
    (SELECT c.t, c.cluster_id, sum(w) AS s FROM (SELECT t, unnest([src, dst]) AS node, {w} AS w FROM smooth) x JOIN clusters c ON c.t = x.t AND c.node = x.node GROUP BY ALL) k
    LEFT JOIN (SELECT e.t, a.cluster_id, 2 * sum({w}) AS s FROM smooth e JOIN clusters a ON a.t = e.t AND a.node = e.src JOIN clusters b ON b.t = e.t AND b.node = e.dst AND a.cluster_id = b.cluster_id GROUP BY ALL) i ON i.t = k.t AND i.cluster_id = k.cluster_id
    JOIN (SELECT t, 2 * sum({w}) AS ts FROM smooth GROUP BY t) z ON z.t = k.t GROUP BY k.t"""


@query(_Q.format(w="sigma_s"))
def modularity_given_clusters(spark, d):
    b = Base(spark, d)
    s = b.smooth().checkpoint()
    return modularity.modularity_sim(density.density_clusters(s, EPS), s).withColumn("q", r6("q"))


@query(_Q.format(w="1.0"))
def modularity_edges(spark, d):
    b = Base(spark, d)
    return modularity.modularity_edges(b.clusters(), b.edges).withColumn("q", r6("q"))


@query("""SELECT t, round(cut / in0 + cut / in1, 6) AS min_max_cut, round(cut / (cut + in0) + cut / (cut + in1), 6) AS normalized_cut FROM
    (SELECT t, count_if(src % 2 <> dst % 2) AS cut, 2 * count_if(src % 2 = 0 AND dst % 2 = 0) AS in0, 2 * count_if(src % 2 = 1 AND dst % 2 = 1) AS in1 FROM edges GROUP BY t)""", "edges")
def two_way_cuts(spark, d):
    b = Base(spark, d)
    sides = b.nodes.withColumn("side", F.col("node") % 2)
    return modularity.cut_scores(sides, b.edges).select("t", r6("min_max_cut"), r6("normalized_cut"))


_LEVELS = [round(0.30 + 0.05 * k, 2) for k in range(9)]


@query()
def eps_sweep(spark, d):
    """Modularity and number of clusters at nine thresholds."""
    return epsilon.sweep_eps(Base(spark, d).smooth().checkpoint(), _LEVELS).withColumn("q", r6("q"))


ORACLES["eps_sweep"] = f"""WITH RECURSIVE {sql.smooth(ALPHA, EPS)},
near AS (SELECT t, eps, src AS x, dst AS y FROM smooth, (SELECT unnest({_LEVELS})::DOUBLE AS eps) WHERE sigma_s >= eps),
both_ways AS (SELECT t, eps, x, y FROM near UNION ALL SELECT t, eps, y, x FROM near),
reach AS (SELECT t, eps, x, y FROM both_ways UNION SELECT r.t, r.eps, r.x, n.y FROM reach r JOIN both_ways n ON n.t = r.t AND n.eps = r.eps AND n.x = r.y),
clusters AS (SELECT t, eps, min(y) AS cluster_id, x AS node FROM reach GROUP BY t, eps, x),
k AS (SELECT c.t, c.eps, c.cluster_id, sum(w) AS s FROM (SELECT t, unnest([src, dst]) AS node, sigma_s AS w FROM smooth) x JOIN clusters c ON c.t = x.t AND c.node = x.node GROUP BY ALL),
i AS (SELECT e.t, a.eps, a.cluster_id, 2 * sum(e.sigma_s) AS s FROM smooth e JOIN clusters a ON a.t = e.t AND a.node = e.src JOIN clusters b ON b.t = e.t AND b.eps = a.eps AND b.node = e.dst AND a.cluster_id = b.cluster_id GROUP BY ALL),
z AS (SELECT t, 2 * sum(sigma_s) AS ts FROM smooth GROUP BY t),
q AS (SELECT k.t, k.eps, sum(coalesce(i.s, 0) / ts - (k.s / ts) ** 2) AS q, count(*)::BIGINT AS n FROM k LEFT JOIN i USING (t, eps, cluster_id) JOIN z USING (t) GROUP BY ALL)
SELECT g.t, g.eps, round(coalesce(q, 0), 6) AS q, coalesce(n, 0) AS n_clusters FROM (SELECT t, eps FROM z, (SELECT unnest({_LEVELS})::DOUBLE AS eps)) g LEFT JOIN q USING (t, eps)"""


@query()
def eps_hillclimb(spark, d):
    """Where the climb ends in every snapshot, and in how many steps."""
    s = Base(spark, d, alpha=1.0).smooth().checkpoint()
    return epsilon.best_eps(epsilon.search_eps(s)).select("t", r6("eps"), r6("q"), "n_clusters", "moves")


@query()
def eps_trace(spark, d):
    """Every level the climb looks at."""
    return epsilon.search_eps(Base(spark, d, alpha=1.0).smooth().checkpoint()).withColumns({"eps": r6("eps"), "q": r6("q")})


for _rule, _oracle in {
    "identity": "SELECT t, node AS v, node AS w, 1 AS score FROM cn",
    "edge": "SELECT t, node AS v, node AS w, 1 AS score FROM cn UNION ALL SELECT t, src, dst, 1 FROM ce UNION ALL SELECT t, dst, src, 1 FROM ce",
    "neighbour": "SELECT b.t, a.node AS v, b.node AS w, count(*) AS score FROM adj a JOIN adj b ON b.t = a.t + 1 AND a.nbr = b.nbr GROUP BY ALL",
}.items():

    def _links(spark, d, rule=_rule):
        b = Base(spark, d)
        return links.links(b.edges, b.nodes, rule)

    QUERIES[f"links_{_rule}"] = _links
    ORACLES[f"links_{_rule}"] = sql.run(_oracle, "links")


@query("SELECT 'edge' AS rule, t, (SELECT count(*) FROM cn WHERE cn.t = k.t) + 2 * (SELECT count(*) FROM ce WHERE ce.t = k.t) AS n FROM (SELECT DISTINCT t FROM cn) k UNION ALL SELECT 'identity', t, count(*) FROM cn GROUP BY t UNION ALL SELECT 'neighbour', t, count(*) FROM (SELECT DISTINCT b.t, a.node AS v, b.node AS w FROM adj a JOIN adj b ON b.t = a.t + 1 AND a.nbr = b.nbr) GROUP BY t", "links")
def partite_counts(spark, d):
    b = Base(spark, d)
    parts = [links.links(b.edges, b.nodes, r).groupBy("t").agg(F.count("*").alias("n")).withColumn("rule", F.lit(r)) for r in ("identity", "edge", "neighbour")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query("SELECT t, c_prev, c_cur, n_node, n_edge, links FROM cell", "links")
def link_cells(spark, d):
    b = Base(spark, d)
    return links.link_cells(b.clusters(), b.edges)


@query("SELECT t, c_prev, c_cur, sum(n)::BIGINT AS links FROM (SELECT t, c_prev, c_cur, n_node AS n FROM nn UNION ALL SELECT e.t, a.cluster_id, b.cluster_id, count(*) FROM (SELECT t, src AS v, dst AS w FROM ce UNION ALL SELECT t, dst, src FROM ce) e JOIN clusters a ON a.t = e.t - 1 AND a.node = e.v JOIN clusters b ON b.t = e.t AND b.node = e.w GROUP BY ALL) GROUP BY ALL", "links")
def link_cells_enum(spark, d):
    b = Base(spark, d)
    return links.link_cells(b.clusters(), b.edges, "enumerate").select("t", "c_prev", "c_cur", "links")


@query("SELECT t, 'prev' AS side, cluster_id, links FROM mp UNION ALL SELECT t, 'cur', cluster_id, links FROM mc", "links")
def link_margins(spark, d):
    b = Base(spark, d)
    return links.link_margins(b.clusters(), b.edges, b.nodes)


@query("SELECT t, links FROM tot", "links")
def link_total(spark, d):
    b = Base(spark, d)
    return links.link_total(b.edges, b.nodes)


@query("SELECT t, coalesce((SELECT sum(links) FROM cell c WHERE c.t = k.t), 0)::BIGINT AS cells, coalesce((SELECT sum(links) FROM mp c WHERE c.t = k.t), 0)::BIGINT AS prev, coalesce((SELECT sum(links) FROM mc c WHERE c.t = k.t), 0)::BIGINT AS cur, links AS total, true AS holds FROM tot k", "links")
def link_bounds(spark, d):
    b = Base(spark, d)
    c = b.clusters()
    return links.link_bounds(links.link_cells(c, b.edges), links.link_margins(c, b.edges, b.nodes), links.link_total(b.edges, b.nodes))


@query("SELECT t, c_prev, c_cur, round(unit_mi, 6) AS unit_mi FROM unit", "links")
def unit_mi(spark, d):
    b = Base(spark, d)
    return b.units(b.clusters()).select("t", "c_prev", "c_cur", r6("unit_mi"))


@query("SELECT t, round(sum(unit_mi), 6) AS mi FROM unit GROUP BY t", "links")
def link_mi(spark, d):
    b = Base(spark, d)
    return mapping.link_mi(b.units(b.clusters())).select("t", r6("mi"))


@query()
def greedy_map(spark, d):
    """Mapped pairs in order, with their gains."""
    b = Base(spark, d)
    return mapping.greedy_map(b.units(b.clusters()).checkpoint()).select("t", "c_prev", "c_cur", r6("unit_mi"), r6("mi_gain"), "pick_order")


@query()
def match_jaccard(spark, d):
    """The baseline that matches clusters by shared members."""
    return mapping.match_by_jaccard(Base(spark, d).clusters()).withColumn("jaccard", r6("jaccard"))


@query("SELECT t, c_prev, c_cur, links, round(density, 6) AS density FROM dens", "links")
def link_density(spark, d):
    b = Base(spark, d)
    return b.dense(b.clusters()).select("t", "c_prev", "c_cur", "links", r6("density"))


@query("SELECT s.t, s.cluster_id, n AS n_nodes, coalesce(m, 0) AS n_edges, round(2 * coalesce(m, 0) / (n * (n - 1)), 6) AS density FROM size s LEFT JOIN (SELECT e.t, a.cluster_id, count(*) AS m FROM edges e JOIN clusters a ON a.t = e.t AND a.node = e.src JOIN clusters b ON b.t = e.t AND b.node = e.dst AND a.cluster_id = b.cluster_id GROUP BY ALL) USING (t, cluster_id)", "links")
def cluster_density(spark, d):
    b = Base(spark, d)
    return links.cluster_density(b.clusters(), b.edges).withColumn("density", r6("density"))


@query("SELECT t, c_prev, c_cur, round(density, 6) AS density FROM dens WHERE round(density, 9) > 0.2", "links")
def threshold_stages(spark, d):
    b = Base(spark, d)
    return lifecycle.threshold_pairs(b.dense(b.clusters()), 0.2).withColumn("density", r6("density"))


_FREE = """SELECT t, 'dissolving' AS stage, count(*) AS n FROM (SELECT DISTINCT t + 1 AS t, cluster_id FROM clusters WHERE t < (SELECT max(t) FROM clusters)) k WHERE NOT EXISTS (SELECT 1 FROM dens d WHERE d.t = k.t AND d.c_prev = k.cluster_id AND round(density, 9) > 0.2) GROUP BY t
UNION ALL SELECT t, 'forming', count(*) FROM (SELECT DISTINCT t, cluster_id FROM clusters WHERE t > (SELECT min(t) FROM clusters)) k WHERE NOT EXISTS (SELECT 1 FROM dens d WHERE d.t = k.t AND d.c_cur = k.cluster_id AND round(density, 9) > 0.2) GROUP BY t"""


@query(_FREE, "links")
def not_exists_stage(spark, d):
    """Clusters without a dense counterpart, as the rules say it: NOT EXISTS."""
    b = Base(spark, d)
    c = b.clusters()
    b.dense(c).createOrReplaceTempView("cf_dens")
    c.createOrReplaceTempView("cf_clusters")
    return spark.sql("""SELECT t, 'dissolving' AS stage, count(*) AS n FROM (SELECT DISTINCT t + 1 AS t, cluster_id FROM cf_clusters WHERE t < (SELECT max(t) FROM cf_clusters)) k
        WHERE NOT EXISTS (SELECT 1 FROM cf_dens d WHERE d.t = k.t AND d.c_prev = k.cluster_id AND round(d.density, 9) > 0.2) GROUP BY t
        UNION ALL SELECT t, 'forming', count(*) FROM (SELECT DISTINCT t, cluster_id FROM cf_clusters WHERE t > (SELECT min(t) FROM cf_clusters)) k
        WHERE NOT EXISTS (SELECT 1 FROM cf_dens d WHERE d.t = k.t AND d.c_cur = k.cluster_id AND round(d.density, 9) > 0.2) GROUP BY t""")


@query(_FREE, "links")
def forming_only(spark, d):
    b = Base(spark, d)
    c = b.clusters()
    s = lifecycle.stages(lifecycle.threshold_pairs(b.dense(c), 0.2), c)
    return s.where("stage <> 'evolving'").groupBy("t", "stage").agg(F.count("*").alias("n"))


@query("SELECT t, c_prev AS cluster_id, count(*) AS n, 'split' AS event FROM dens WHERE round(density, 9) > 0.1 GROUP BY ALL HAVING count(*) > 1 UNION ALL SELECT t, c_cur, count(*), 'merge' FROM dens WHERE round(density, 9) > 0.1 GROUP BY ALL HAVING count(*) > 1", "links")
def split_merge(spark, d):
    b = Base(spark, d)
    return lifecycle.split_merge(b.dense(b.clusters()), 0.1)


_BEST = """best AS (SELECT t, c_prev, c_cur FROM dens WHERE round(density, 9) > 0.2 QUALIFY row_number() OVER (PARTITION BY t, c_prev ORDER BY round(density, 9) DESC, c_cur) = 1 AND row_number() OVER (PARTITION BY t, c_cur ORDER BY round(density, 9) DESC, c_prev) = 1)"""


def _mutual(b: Base, c: DataFrame) -> DataFrame:
    dense = lifecycle.threshold_pairs(b.dense(c), 0.2).withColumn("density", F.round("density", 9))
    row = F.row_number().over(Window.partitionBy("t", "c_prev").orderBy(F.desc("density"), "c_cur"))
    col = F.row_number().over(Window.partitionBy("t", "c_cur").orderBy(F.desc("density"), "c_prev"))
    return dense.withColumns({"r": row, "c": col}).where("r = 1 AND c = 1").drop("r", "c")


@query()
def communities(spark, d):
    """Chains of mutually densest clusters."""
    b = Base(spark, d)
    c = b.clusters()
    return lifecycle.communities(_mutual(b, c), c)


_CHAIN = sql.run("", "links").rstrip() + f""",
{_BEST},
chain AS (SELECT k.t, k.cluster_id, k.t AS t0, k.cluster_id AS c0 FROM (SELECT DISTINCT t, cluster_id FROM clusters) k ANTI JOIN best b ON b.t = k.t AND b.c_cur = k.cluster_id
    UNION ALL SELECT b.t, b.c_cur, c.t0, c.c0 FROM chain c JOIN best b ON b.t = c.t + 1 AND b.c_prev = c.cluster_id)
"""
ORACLES["communities"] = _CHAIN + "SELECT t0 || ':' || c0 AS community_id, t, cluster_id, t - t0 AS step FROM chain"


@query()
def lifetime_stats(spark, d):
    return lifecycle.lifetime_stats(communities(spark, d)).withColumn("mean_length", r6("mean_length"))


ORACLES["lifetime_stats"] = _CHAIN + "SELECT count(*) AS n_communities, round(avg(n), 6) AS mean_length FROM (SELECT count(*) AS n FROM chain GROUP BY t0, c0)"


@query()
def chain_signature(spark, d):
    b = Base(spark, d)
    c = b.clusters()
    return lifecycle.chain_signature(lifecycle.communities(_mutual(b, c), c), c)


ORACLES["chain_signature"] = _CHAIN + "SELECT t0 || ':' || c0 AS community_id, count(*) AS length, string_agg(n::VARCHAR, ',' ORDER BY c.t) AS signature FROM chain c JOIN size s ON s.t = c.t AND s.cluster_id = c.cluster_id GROUP BY t0, c0"


@query()
def chain_quality(spark, d):
    """Least and mean densities along every community."""
    b = Base(spark, d)
    c = b.clusters()
    out = lifecycle.chain_quality(lifecycle.communities(_mutual(b, c), c), links.cluster_density(c, b.edges), b.dense(c))
    return out.select("community_id", "length", *(r6(x) for x in ("min_density", "mean_density", "min_links", "mean_links")), "is_clique_chain")


@query()
def substages(spark, d):
    b = Base(spark, d)
    c = b.clusters()
    return lifecycle.substages(_mutual(b, c), c)


ORACLES["substages"] = _CHAIN + """SELECT b.t, b.c_prev, b.c_cur, CASE WHEN k = p.n AND k = q.n THEN 'stable' WHEN k = p.n THEN 'growing' WHEN k = q.n THEN 'shrinking' ELSE 'drifting' END AS substage FROM best b
JOIN size p ON p.t = b.t - 1 AND p.cluster_id = b.c_prev JOIN size q ON q.t = b.t AND q.cluster_id = b.c_cur LEFT JOIN (SELECT t, c_prev, c_cur, n_node AS k FROM nn) n ON n.t = b.t AND n.c_prev = b.c_prev AND n.c_cur = b.c_cur"""


@query()
def stage_counts(spark, d):
    """Evolving, dissolving and forming communities of every step."""
    b = Base(spark, d)
    c = b.clusters()
    return lifecycle.stages(_mutual(b, c), c).groupBy("t", "stage").agg(F.count("*").alias("n"))


ORACLES["stage_counts"] = _CHAIN + """SELECT t, 'evolving' AS stage, count(*) AS n FROM best GROUP BY t
UNION ALL SELECT k.t + 1, 'dissolving', count(*) FROM (SELECT DISTINCT t, cluster_id FROM clusters WHERE t < (SELECT max(t) FROM clusters)) k ANTI JOIN best b ON b.t = k.t + 1 AND b.c_prev = k.cluster_id GROUP BY k.t
UNION ALL SELECT k.t, 'forming', count(*) FROM (SELECT DISTINCT t, cluster_id FROM clusters WHERE t > (SELECT min(t) FROM clusters)) k ANTI JOIN best b ON b.t = k.t AND b.c_cur = k.cluster_id GROUP BY k.t"""


@query("SELECT round(alpha, 1) AS alpha, count(*) AS n_pairs, count_if(round(alpha * n.sigma_raw + (1 - alpha) * p.sigma_raw, 9) >= 0.4)::BIGINT AS n_active FROM (SELECT unnest([0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9])::DOUBLE AS alpha), sim n JOIN sim p ON p.t = n.t - 1 AND p.src = n.src AND p.dst = n.dst GROUP BY alpha", "sim")
def alpha_grid(spark, d):
    """Pairs that stay near, over a grid of weights."""
    s = Base(spark, d).sim().checkpoint()
    pairs = s.join(s.select((F.col("t") + 1).cast("int").alias("t"), "src", "dst", F.col("sigma_raw").alias("prev")), ["t", "src", "dst"])
    grid = spark.createDataFrame([(round(0.1 * k, 1),) for k in range(1, 10)], "alpha double")
    v = F.round(F.col("alpha") * F.col("sigma_raw") + (1 - F.col("alpha")) * F.col("prev"), 9)
    return pairs.crossJoin(F.broadcast(grid)).groupBy("alpha").agg(F.count("*").alias("n_pairs"), F.count_if(v >= EPS).alias("n_active"))


@query()
def evolve_communities(spark, d):
    """Communities of the whole method, thresholds searched."""
    return evolve(N.user_coactivity(spark, d), EvolveParams()).communities


@query()
def clustering_cost(spark, d):
    """Snapshot, temporal and total cost of smoothed clusters."""
    b = Base(spark, d)
    own = density.density_clusters(smoothing.smooth_similarity(b.sim(), b.nodes, 1.0, EPS), EPS)
    out = measures.clustering_cost(b.clusters(), own, b.nodes, ALPHA)
    return out.select("t", r6("snapshot_cost"), r6("temporal_cost"), r6("cost"))
