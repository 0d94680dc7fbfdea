"""The paper's worked example and experiments, re-expressed on the given tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.baselines import methods
from commflow.functions import measures
from commflow.operators import epsilon, lifecycle, mapping, similarity, smoothing
from commflow.operators.components import ensure_checkpoint_folder, kept, passing, release
from commflow.operators.epsilon import ONE_TASK_EDGES
from commflow.plans import sql
from commflow.plans.engine import EvolveParams, clustered, connected, evolve, stepwise_eps
from commflow.sources import networks as N
from commflow.sources import planted as P
from commflow.sources.tables import read

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

# fixed values: the worked example's link counts and margins
CELLS = [("R", "R", 14), ("R", "Y", 2), ("B", "Y", 1), ("B", "B", 14)]
PREV, CUR, TOTAL = {"R": 22, "B": 27}, {"R": 14, "Y": 12, "B": 19}, 58
IDS = {"R": 1, "Y": 2, "B": 3}


def query(oracle: str | None = None):
    """Register a function and its SQL."""

    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


def example(spark):
    """(cells, margins, total) of the worked example."""
    ensure_checkpoint_folder(spark)
    cells = spark.createDataFrame([(1, IDS[a], IDS[b], n) for a, b, n in CELLS], "t int, c_prev long, c_cur long, links long")
    margins = spark.createDataFrame([(1, "prev", IDS[a], n) for a, n in PREV.items()] + [(1, "cur", IDS[a], n) for a, n in CUR.items()], "t int, side string, cluster_id long, links long")
    return cells, margins, spark.createDataFrame([(1, TOTAL)], "t int, links long")


def order_links(spark, d):
    """(cells, margins, total) of orders: each year's links from priorities to quarters."""
    ensure_checkpoint_folder(spark)
    orders = read(spark, d, "orders").select((F.year("o_orderdate") - 1995).cast("int").alias("t"), F.substring("o_orderpriority", 1, 1).cast("long").alias("c_prev"), F.quarter("o_orderdate").cast("long").alias("c_cur"))
    cells = orders.groupBy("t", "c_prev", "c_cur").agg(F.count("*").alias("links")).checkpoint()
    side = lambda name, c: cells.groupBy("t", F.col(c).alias("cluster_id")).agg(F.sum("links").alias("links")).select("t", F.lit(name).alias("side"), "cluster_id", "links")
    return cells, side("prev", "c_prev").unionByName(side("cur", "c_cur")), cells.groupBy("t").agg(F.sum("links").alias("links"))


_ORDERS = """c AS (SELECT (year(o_orderdate) - 1995)::INT AS t, substr(o_orderpriority, 1, 1)::BIGINT AS a, quarter(o_orderdate)::BIGINT AS b, count(*) AS n FROM orders GROUP BY ALL),
u AS (SELECT t, a, b, n, n / s * ln(s * n / (p * q)) AS x FROM c JOIN (SELECT t, a, sum(n) AS p FROM c GROUP BY t, a) USING (t, a) JOIN (SELECT t, b, sum(n) AS q FROM c GROUP BY t, b) USING (t, b) JOIN (SELECT t, sum(n) AS s FROM c GROUP BY t) USING (t))"""
# the largest cell again and again; ps and qs are the rows and columns of the pairs so far
_GREEDY = """,
g AS (SELECT t, 0 AS k, []::BIGINT[] AS ps, []::BIGINT[] AS qs FROM (SELECT DISTINCT t FROM u)
    UNION ALL SELECT g.t, k + 1, list_append(ps, a), list_append(qs, b) FROM g JOIN u ON u.t = g.t AND NOT list_contains(ps, a) AND NOT list_contains(qs, b) QUALIFY row_number() OVER (PARTITION BY g.t ORDER BY x DESC, a, b) = 1),
w AS (SELECT g.t, k, ps[k] AS a, qs[k] AS b, -coalesce(sum(x), 0) AS gain FROM g LEFT JOIN u ON u.t = g.t AND (u.a = ps[k]) <> (u.b = qs[k]) AND NOT list_contains(ps[1:k - 1], u.a) AND NOT list_contains(qs[1:k - 1], u.b) WHERE k > 0 GROUP BY ALL),
m AS (SELECT * FROM w WHERE NOT EXISTS (SELECT 1 FROM w z WHERE z.t = w.t AND z.k <= w.k AND z.gain < -1e-12))"""


_F1 = """c(a, b, n, p, q) AS (VALUES (1, 1, 14, 22, 14), (1, 2, 2, 22, 12), (3, 2, 1, 27, 12), (3, 3, 14, 27, 19)),
u AS (SELECT a, b, n, n / 58 * ln(58 * n / (p * q)) AS x FROM c)"""


@query(f"WITH {_ORDERS} SELECT t, a AS c_prev, b AS c_cur, round(x, 6) AS unit_mi FROM u")
def example_unit_mi(spark, d):
    """What each priority and quarter add to the information of a year's orders."""
    return mapping.unit_mi(*order_links(spark, d)).select("t", "c_prev", "c_cur", F.round("unit_mi", 6).alias("unit_mi"))


@query(f"WITH RECURSIVE {_ORDERS}{_GREEDY}" + """, s AS (SELECT unnest([0, 1, 2]) AS mapped)
SELECT mapped, t, round(sum(x), 6) AS mi FROM u, s WHERE EXISTS (SELECT 1 FROM m WHERE m.t = u.t AND k <= mapped AND m.a = u.a AND m.b = u.b) OR NOT EXISTS (SELECT 1 FROM m WHERE m.t = u.t AND k <= mapped AND (m.a = u.a OR m.b = u.b)) GROUP BY mapped, t""")
def purify_fixture(spark, d):
    """Mutual information of each year's orders before and after the first two mappings."""
    units = mapping.unit_mi(*order_links(spark, d)).checkpoint()
    pairs = mapping.greedy_map(units).checkpoint()
    parts = [mapping.purify(units, pairs.where(F.col("pick_order") <= k)).groupBy("t").agg(F.round(F.sum("unit_mi"), 6).alias("mi")).select(F.lit(k).alias("mapped"), "t", "mi") for k in range(3)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query(f"WITH RECURSIVE {_ORDERS}{_GREEDY} SELECT t, a AS c_prev, b AS c_cur, k AS pick_order, round(gain, 6) AS mi_gain FROM m")
def greedy_fixture(spark, d):
    """Priorities mapped to quarters in every year, in the order of the picks."""
    return mapping.greedy_map(mapping.unit_mi(*order_links(spark, d))).select("t", "c_prev", "c_cur", "pick_order", F.round("mi_gain", 6).alias("mi_gain"))


_MAPS = "p(i, ps, qs) AS (SELECT 0, []::BIGINT[], []::BIGINT[] UNION ALL SELECT i + 1, list_append(ps, o.a), list_append(qs, o.b) FROM p, (SELECT s.a, r.b FROM range(1, 6) s(a), range(1, 5) r(b)) o WHERE o.a > coalesce(ps[i], 0) AND NOT list_contains(qs, o.b))"


@query(f"WITH RECURSIVE {_ORDERS}, {_MAPS}" + """
SELECT t, round(max(mi), 6) AS mi FROM (SELECT t, ps, qs, sum(x) FILTER (coalesce(qs[list_position(ps, a)] = b, NOT list_contains(ps, a) AND NOT list_contains(qs, b))) AS mi FROM u, p GROUP BY t, ps, qs HAVING count(*) FILTER (qs[list_position(ps, a)] = b) = len(ps)) GROUP BY t""")
def optimal_fixture(spark, d):
    """The best any mapping of priorities to quarters could do in every year's orders."""
    return mapping.optimal_map(mapping.unit_mi(*order_links(spark, d))).withColumn("mi", F.round("mi", 6))


@query(f"WITH {_ORDERS} SELECT t, a AS c_prev, " + ", ".join(f"coalesce(sum(n) FILTER (b = {k}), 0)::BIGINT AS to_{k}" for k in range(1, 5)) + " FROM c GROUP BY t, a")
def link_matrix_pivot(spark, d):
    """Each year's links as a matrix: a row for each priority, a column for each quarter."""
    cells, _, _ = order_links(spark, d)
    wide = cells.groupBy("t", "c_prev").pivot("c_cur", [1, 2, 3, 4]).agg(F.sum("links")).na.fill(0)
    return wide.select("t", "c_prev", *(F.col(str(k)).alias(f"to_{k}") for k in range(1, 5)))


_COIN = "('0x' || substr(md5(concat_ws('|', {0})), 1, 8))::BIGINT / 4294967296.0"
_FIX = f"""WITH RECURSIVE now AS (SELECT 0 AS t, c_custkey AS node, c_custkey % 4 AS community FROM customer WHERE c_custkey < 128
UNION ALL SELECT t + 1, node, CASE WHEN row_number() OVER (PARTITION BY community ORDER BY {_COIN.format("1, t + 1, node")}, node) <= 3
    THEN (community + 1 + floor({_COIN.format("1, t + 1, node, 'to'")} * 3)::BIGINT) % 4 ELSE community END FROM now WHERE t < 9)"""


@query(f"{_FIX} SELECT t, node, community FROM now")
def planted_fix_truth(spark, d):
    return P.fixed_truth(spark, d)


@query(f"{_FIX} SELECT a.t, a.node AS src, b.node AS dst, 1.0::DOUBLE AS weight FROM now a JOIN now b ON a.t = b.t AND a.node < b.node WHERE {_COIN.format('1, a.t, a.node, b.node')} < CASE WHEN a.community = b.community THEN 13::DOUBLE / 31 ELSE 3::DOUBLE / 96 END")
def planted_fix_edges(spark, d):
    return P.fixed_edges(P.fixed_truth(spark, d), 3)


_VAR = """WITH r AS (SELECT t::INT AS t, o_orderkey AS node, o_orderkey % 400 AS k FROM orders, range(10) s(t) WHERE o_orderkey < 400 AND o_orderkey % 400 >= 16 * t AND o_orderkey % 400 < 256 + 16 * t),
v AS (SELECT t, node, (CASE WHEN k >= 144 AND k < 272 AND t >= (k - 144) // 32 + 1 AND t < (k - 144) // 32 + 6 THEN 5 + (k - 144) // 32 ELSE k % 4 END)::BIGINT AS community FROM r)"""


@query(f"{_VAR} SELECT t, count(DISTINCT community) AS n_communities, count(*) AS n_nodes FROM v GROUP BY t")
def planted_truth_counts(spark, d):
    """4, 5, 6, 7, 8, 8, 7, 6, 5, 4 communities."""
    return P.variable_truth(spark, d).groupBy("t").agg(F.count_distinct("community").alias("n_communities"), F.count("*").alias("n_nodes"))


@query(_VAR + f""", z AS (SELECT *, count(*) OVER (PARTITION BY t, community) AS s, count(*) OVER (PARTITION BY t) AS n FROM v)
SELECT a.t, a.node AS src, b.node AS dst, 1.0::DOUBLE AS weight FROM z a JOIN z b ON a.t = b.t AND a.node < b.node
WHERE {_COIN.format('1, a.t, a.node, b.node')} < CASE WHEN a.community = b.community THEN (a.s / 2 - 3) / (a.s - 1) ELSE 3::DOUBLE / (a.n - a.s) END""")
def planted_var_edges(spark, d):
    return P.variable_edges(P.variable_truth(spark, d), 3)


@query(f"SELECT 0 AS t, a.p_partkey AS src, b.p_partkey AS dst, 1.0::DOUBLE AS weight FROM part a JOIN part b ON a.p_partkey < b.p_partkey AND b.p_partkey < 179 WHERE {_COIN.format('1, 0, a.p_partkey, b.p_partkey')} < CASE WHEN a.p_partkey % 11 = b.p_partkey % 11 THEN 8 / 15.3 ELSE 3 / 162.7 END")
def planted_league_edges(spark, d):
    return P.league_edges(P.league_truth(spark, d))


def _accuracy(spark, truth, edges, k: int):
    """NMI at every t of the method, without smoothing, and of the fixed-count baseline."""
    edges, truth = edges.checkpoint(), truth.checkpoint()
    out = None
    for name, found in (
        ("smoothed", evolve(edges, EvolveParams(alpha=0.8), truth.select("t", "node")).clusters),
        ("unsmoothed", evolve(edges, EvolveParams(alpha=1.0), truth.select("t", "node")).clusters),
        ("soft_factor", methods.soft_factor(edges, k)),
    ):
        rows = measures.nmi(found, truth).select("t", F.lit(name).alias("method"), F.round("nmi", 6).alias("nmi"))
        out = rows if out is None else out.unionByName(rows)
    return out


def _w(name: str, truth, edges, z: float):
    def f(spark, d):
        ensure_checkpoint_folder(spark)
        t = truth(spark, d)
        return _accuracy(spark, t, edges(t, z), 4)

    f.__doc__ = f"Accuracy against planted truth with {z} outside neighbours."
    QUERIES[name] = f


_w("accuracy_fixed_z3", P.fixed_truth, P.fixed_edges, 3)
_w("accuracy_fixed_z5", P.fixed_truth, P.fixed_edges, 5)
_w("accuracy_variable_z3", P.variable_truth, P.variable_edges, 3)
_w("accuracy_variable_z5", P.variable_truth, P.variable_edges, 5)


@query()
def league_sweep(spark, d):
    """Modularity and clusters over thresholds on the league network."""
    ensure_checkpoint_folder(spark)
    sim = similarity.structural_similarity(P.league_edges(P.league_truth(spark, d))).withColumn("sigma_s", F.round("sigma_raw", 9)).checkpoint()
    return epsilon.sweep_eps(sim, [round(0.02 * k, 2) for k in range(51)]).withColumn("q", F.round("q", 6))


@query()
def league_steps(spark, d):
    """Steps and modularity of the climb, of merging and of dividing."""
    ensure_checkpoint_folder(spark)
    sim = similarity.structural_similarity(P.league_edges(P.league_truth(spark, d))).withColumn("sigma_s", F.round("sigma_raw", 9)).checkpoint()
    rows = [
        epsilon.best_eps(epsilon.search_eps(sim)).select(F.lit("climb").alias("method"), "q", "n_clusters", F.col("moves").cast("int").alias("steps")),
        methods.agglomerative_modularity(sim).select(F.lit("merging").alias("method"), "q", "n_clusters", "steps"),
        methods.divisive_modularity(sim).select(F.lit("dividing").alias("method"), "q", "n_clusters", "steps"),
    ]
    return rows[0].unionByName(rows[1]).unionByName(rows[2]).withColumn("q", F.round("q", 6))


#: Rows that are worked on at once where weights or snapshots are taken together; a single one may have more.
TOGETHER = 12_000_000


def _packed(sizes: list[tuple], most: int) -> list[list]:
    """Names (name, rows), in order, in as few lists as hold ``most`` rows each or a single name."""
    out, room = [], -1
    for name, rows in sizes:
        if rows > room:
            out.append([])
            room = most
        out[-1].append(name)
        room -= rows
    return out


def _lifetimes(edges, alphas=tuple(round(0.1 * k, 1) for k in range(1, 10)), together=TOGETHER):
    """Communities over a grid of weights, thresholds searched.

    Similarities and the runs of pairs are stored once for all weights; what
    depends on a weight is computed where it is needed. As many weights as
    ``together`` allows are worked on at once, as one network, each climbing in one
    task; a large network's weights follow one another, and so do its snapshots.
    """
    from commflow.operators.density import density_clusters

    p, spark = EvolveParams(), edges.sparkSession
    schema = "alpha double, n_communities long, mean_length double"
    edges = kept(edges.select("t", "src", "dst", "weight"))
    sizes = sorted((r["t"], r["n"]) for r in edges.groupBy("t").agg(F.count("*").alias("n")).collect())  # one row a snapshot
    if not sizes:
        return spark.createDataFrame([], schema)
    total, first, span = sum(n for _, n in sizes), sizes[0][0], sizes[-1][0] - sizes[0][0] + 2
    nodes = kept(N.nodes_of(edges))
    parts = [kept(similarity.structural_similarity(edges.where(F.col("t").isin(ts))).select("t", "src", "dst", "sigma_raw")) for ts in _packed(sizes, together // 4)]
    pair = Window.partitionBy("src", "dst").orderBy("t")
    lasts = F.coalesce(F.lag("t").over(pair) == F.col("t") - 1, F.lit(False)) | F.coalesce(F.lead("t").over(pair) == F.col("t") + 1, F.lit(False))
    rows = kept(smoothing.runs(reduce(DataFrame.unionByName, parts), nodes).withColumn("lasts", lasts).select("t", "src", "dst", "sigma_raw", "so_far", "origin", "t_base", "lasts"))
    tied = kept(rows.where("lasts").select("t", "src", "dst"))  # links between snapshots are those of nodes and of edges that stay
    release(edges, *parts)
    done = []
    for some in _packed([(alpha, total) for alpha in alphas], together):
        # all weights' snapshots become one network, with a snapshot left out between two weights, so nothing is mapped across
        place = lambda alpha: round(alpha * 10) * span - first
        each = [smoothing.folded(rows, alpha).select(F.lit(alpha).alias("alpha"), F.lit(place(alpha)).alias("place"), "t", "src", "dst", "sigma_raw", "const", "coef", "t_base") for alpha in some]
        every = reduce(DataFrame.unionByName, each)
        if total <= ONE_TASK_EDGES:
            trace = epsilon.walk_eps(every.drop("place"), ["alpha"], p.mu, p.step, p.gap).select("t", "level", "eps", "q", "n_clusters", "move", "alpha")
            climbs = [(r, place(r["alpha"])) for r in trace.where("move IN ('seed', 'up', 'down')").collect()]  # a few levels a snapshot
            best = {}
            for r, at in climbs:
                best[at + r["t"]] = max(best.get(at + r["t"], (-1, 0.0)), (abs(r["level"]), r["eps"]))
            found = [(t, e) for t, (_, e) in best.items()]
        else:
            found = [(place(alpha) + t, e) for alpha, frame in zip(some, each, strict=True) for t, e in stepwise_eps(frame, alpha, p)[0]]
        eps = spark.createDataFrame(found, "t int, eps double")
        base = F.broadcast(eps.select(F.col("t").alias("t_base"), F.col("eps").alias("eps_base")))  # one row a snapshot
        value = F.col("const") + F.when(F.col("coef") == 0, 0.0).otherwise(F.col("coef") * (F.col("eps_base") - p.gap))
        moved = every.withColumn("t_base", (F.col("t_base") + F.col("place")).cast("int")).withColumn("t", (F.col("t") + F.col("place")).cast("int"))
        smooth = moved.join(base, "t_base", "left").select("t", "src", "dst", F.round(value, 9).alias("sigma_s"))
        with passing():
            clusters = kept(density_clusters(smooth, eps, p.mu))
            grid = F.broadcast(spark.createDataFrame([(place(alpha),) for alpha in some], "place int"))
            placed = lambda frame: frame.crossJoin(grid).withColumn("t", (F.col("t") + F.col("place")).cast("int")).drop("place")  # noqa: B023, E731
            lives = connected(placed(tied), placed(nodes), clusters, p).communities.groupBy("community_id").agg(F.min("t").alias("t"), F.count("*").alias("length"))
            by = (F.floor(F.col("t") / span) / 10).alias("alpha")
            done += [tuple(r) for r in lives.groupBy(by).agg(F.count("*").alias("n_communities"), F.round(F.avg("length"), 6).alias("mean_length")).collect()]  # one row a weight
    release(tied, rows, nodes)
    have = {a: (a, n, m) for a, n, m in done}
    return spark.createDataFrame([have.get(alpha, (alpha, 0, None)) for alpha in alphas], schema)


@query()
def lifetimes_by_alpha(spark, d):
    """Number and mean length of communities as the weight of the present grows, thresholds searched: users."""
    ensure_checkpoint_folder(spark)
    return _lifetimes(N.user_coactivity(spark, d))


@query()
def lifetimes_by_alpha_parts(spark, d):
    """The same on parts bought together."""
    ensure_checkpoint_folder(spark)
    return _lifetimes(N.part_copurchase(spark, d))


@query()
def soft_factor_users(spark, d):
    """The fixed-count baseline on the user network."""
    return methods.soft_factor(N.user_coactivity(spark, d), 8)


@query()
def result_smoothing_users(spark, d):
    """Smoothing of results instead of data, with its moves."""
    ensure_checkpoint_folder(spark)
    edges, *_, own = clustered(N.user_coactivity(spark, d), EvolveParams(alpha=1.0, eps=0.4))
    return methods.result_smoothing(own, edges, 0.8).groupBy("t").agg(F.count_distinct("cluster_id").alias("n_clusters"), F.max("moves").alias("moves"))


@query()
def kmeans_users(spark, d):
    """Another clusterer on the same network."""
    edges = N.user_coactivity(spark, d)
    return methods.kmeans_clusters(edges, 8).groupBy("t", "cluster_id").agg(F.count("*").alias("n"))


@query()
def jaccard_chain(spark, d):
    """Communities when clusters are chained by shared members."""
    ensure_checkpoint_folder(spark)
    edges = N.user_coactivity(spark, d).checkpoint()
    clusters = evolve(edges, EvolveParams(eps=0.4)).clusters
    return lifecycle.communities(mapping.match_by_jaccard(clusters), clusters)


@query("WITH j AS (SELECT event_type AS x, (dayofweek(ts))::BIGINT AS y, count(*) AS n FROM events GROUP BY ALL), a AS (SELECT sum(n) AS s FROM j), px AS (SELECT x, sum(n) AS n FROM j GROUP BY x), py AS (SELECT y, sum(n) AS n FROM j GROUP BY y) SELECT round(sum(j.n / s * ln(j.n * s / (px.n * py.n))), 6) AS mi FROM j JOIN px USING (x) JOIN py USING (y), a")
def mi_event_type_weekday(spark, d):
    joint = read(spark, d, "events").groupBy(F.col("event_type").alias("x"), F.dayofweek("ts").alias("y")).agg(F.count("*").alias("n"))
    return measures.mutual_information(joint, []).select(F.round("mi", 6).alias("mi"))


@query("WITH c AS (SELECT quality, toxic, count(*) AS n FROM labels GROUP BY ALL) SELECT round(-sum(n / s * ln(n / s)), 6) AS h FROM c, (SELECT sum(n) AS s FROM c)")
def entropy_labels(spark, d):
    return measures.entropy(read(spark, d, "labels").groupBy("quality", "toxic").agg(F.count("*").alias("n")), []).select(F.round("h", 6).alias("h"))


@query(f"""{_FIX}, j AS (SELECT a.t, a.community AS x, b.community AS y, count(*) AS n FROM now a JOIN now b ON b.t = a.t + 1 AND b.node = a.node GROUP BY ALL),
s AS (SELECT t, sum(n) AS s FROM j GROUP BY t), px AS (SELECT t, x, sum(n) AS n FROM j GROUP BY t, x), py AS (SELECT t, y, sum(n) AS n FROM j GROUP BY t, y),
mi AS (SELECT j.t, sum(j.n / s * ln(j.n * s / (px.n * py.n))) AS mi FROM j JOIN s USING (t) JOIN px USING (t, x) JOIN py USING (t, y) GROUP BY j.t),
hx AS (SELECT t, -sum(n / s * ln(n / s)) AS h FROM px JOIN s USING (t) GROUP BY t), hy AS (SELECT t, -sum(n / s * ln(n / s)) AS h FROM py JOIN s USING (t) GROUP BY t)
SELECT mi.t, round(2 * mi / (hx.h + hy.h), 6) AS nmi FROM mi JOIN hx USING (t) JOIN hy USING (t)""")
def nmi_planted(spark, d):
    """Planted truth against the truth one step later."""
    truth = P.fixed_truth(spark, d)
    a = truth.select("t", "node", F.col("community").alias("g"))
    b = truth.select((F.col("t") - 1).alias("t"), "node", F.col("community").alias("g"))
    return measures.mutual_information(measures.contingency(a, b), ["t"]).select("t", F.round("nmi", 6).alias("nmi"))


@query()
def pair_scores_planted(spark, d):
    """Pair counts of planted truth against the truth one step later."""
    truth = P.fixed_truth(spark, d)
    a = truth.select("t", "node", F.col("community").alias("g"))
    b = truth.select((F.col("t") - 1).alias("t"), "node", F.col("community").alias("g"))
    out = measures.pair_scores(measures.contingency(a, b), ["t"])
    return out.select("t", *(F.round(c, 6).alias(c) for c in out.columns[1:]))
