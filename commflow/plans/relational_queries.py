"""The relational surroundings of the methods: joins, windows, grouping, sets, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from commflow.operators import links as L
from commflow.plans import sql
from commflow.plans.method_queries import Base
from commflow.sources import networks as N
from commflow.sources import storage
from commflow.sources.tables import read

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(oracle: str, base: str | None = None):
    """Register a function and its SQL, alone or over a chain of CTEs."""

    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = sql.run(oracle, base) if base else oracle
        return f

    return add


@query("SELECT event_id, user_id, event_type FROM events WHERE value > 50")
def scan_events(spark, d):
    return read(spark, d, "events").where("value > 50").select("event_id", "user_id", "event_type")


@query("SELECT event_id FROM events WHERE (event_type IN ('click', 'purchase') OR event_type LIKE 's%') AND value BETWEEN 10 AND 80 AND user_id IS NOT NULL")
def filter_mix(spark, d):
    e = read(spark, d, "events")
    return e.where((F.col("event_type").isin("click", "purchase") | F.col("event_type").like("s%")) & F.col("value").between(10, 80) & F.col("user_id").isNotNull()).select("event_id")


@query("SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity < 10 THEN 'few' WHEN l_quantity < 30 THEN 'some' ELSE 'many' END AS kind FROM lineitem")
def case_kind(spark, d):
    return read(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.when(F.col("l_quantity") < 10, "few").when(F.col("l_quantity") < 30, "some").otherwise("many").alias("kind"))


@query("SELECT DISTINCT src, dst FROM edges", "edges")
def dedup_edges(spark, d):
    return N.user_coactivity(spark, d).dropDuplicates(["src", "dst"]).select("src", "dst")


@query("SELECT DISTINCT least(l_partkey, l_suppkey) AS src, greatest(l_partkey, l_suppkey) AS dst FROM lineitem WHERE l_partkey <> l_suppkey")
def canonical_edges(spark, d):
    e = read(spark, d, "lineitem").where("l_partkey <> l_suppkey")
    return e.select(F.least("l_partkey", "l_suppkey").alias("src"), F.greatest("l_partkey", "l_suppkey").alias("dst")).distinct()


@query("SELECT n_name, count(*) AS n, round(avg(c_acctbal), 4) AS mean_balance FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def broadcast_nation(spark, d):
    nation = read(spark, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name")
    return read(spark, d, "customer").join(F.broadcast(nation), "c_nationkey").groupBy("n_name").agg(F.count("*").alias("n"), F.round(F.avg("c_acctbal"), 4).alias("mean_balance"))


@query("SELECT c.t, c.cluster_id, count(*) AS n_edges FROM edges e JOIN clusters c ON c.t = e.t AND c.node = e.src JOIN clusters x ON x.t = e.t AND x.node = e.dst AND x.cluster_id = c.cluster_id GROUP BY ALL", "clusters")
def edges_in_clusters(spark, d):
    b = Base(spark, d)
    return L.cluster_density(b.clusters(), b.edges).where("n_edges > 0").select("t", "cluster_id", "n_edges")


@query("SELECT c.t, n_name, count(*) AS n FROM clusters c JOIN customer ON c_custkey = c.node JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL", "clusters")
def cluster_by_nation(spark, d):
    c = Base(spark, d).clusters().withColumnRenamed("node", "c_custkey")
    nation = read(spark, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name")
    return c.join(read(spark, d, "customer").select("c_custkey", "c_nationkey"), "c_custkey").join(F.broadcast(nation), "c_nationkey").groupBy("t", "n_name").agg(F.count("*").alias("n"))


@query("SELECT n.t, n.src, n.dst, round(n.sigma_raw - p.sigma_raw, 6) AS change FROM sim n JOIN sim p ON p.t = n.t - 1 AND p.src = n.src AND p.dst = n.dst", "sim")
def pair_prev_join(spark, d):
    s = Base(spark, d).sim()
    before = s.select((F.col("t") + 1).cast("int").alias("t"), "src", "dst", F.col("sigma_raw").alias("prev"))
    return s.join(before.hint("merge"), ["t", "src", "dst"]).select("t", "src", "dst", F.round(F.col("sigma_raw") - F.col("prev"), 6).alias("change"))


@query("SELECT t, node, coalesce((SELECT max(p.t) FROM nodes p WHERE p.node = n.node AND p.t < n.t), -1) AS seen FROM nodes n", "edges")
def asof_previous_seen(spark, d):
    n = Base(spark, d).nodes
    return n.withColumn("seen", F.coalesce(F.last("t", ignorenulls=True).over(Window.partitionBy("node").orderBy("t").rowsBetween(Window.unboundedPreceding, -1)), F.lit(-1)))


@query("SELECT w, count(*) AS n FROM (SELECT epoch_us(ts) // 1000000 AS s FROM events) e JOIN (SELECT i AS w, 1704067200 + i * 86400 * 2 AS a, 1704067200 + i * 86400 * 2 + 86400 * 3 AS b FROM range(15) r(i)) ON s >= a AND s < b GROUP BY w")
def events_in_windows(spark, d):
    """Overlapping windows joined by day buckets, with the exact range as residual."""
    e = read(spark, d, "events").select(N.seconds().alias("s"), F.floor(N.seconds() / 86400).alias("day"))
    w = spark.range(15).select(F.col("id").alias("w"), (F.lit(N.ORIGIN) + F.col("id") * 172800).alias("a")).withColumn("b", F.col("a") + 259200)
    w = w.withColumn("day", F.explode(F.sequence(F.floor(F.col("a") / 86400), F.floor((F.col("b") - 1) / 86400))))
    return e.join(w, "day").where("s >= a AND s < b").groupBy("w").agg(F.count("*").alias("n"))


@query("SELECT t, node, nbr, round(sigma_raw, 6) AS sigma FROM (SELECT t, src AS node, dst AS nbr, sigma_raw FROM sim UNION ALL SELECT t, dst, src, sigma_raw FROM sim) QUALIFY row_number() OVER (PARTITION BY t, node ORDER BY round(sigma_raw, 9) DESC, nbr) <= 2", "sim")
def topk_neighbours(spark, d):
    s = Base(spark, d).sim()
    both = s.select("t", F.col("src").alias("node"), F.col("dst").alias("nbr"), F.round("sigma_raw", 9).alias("sigma")).unionByName(s.select("t", F.col("dst").alias("node"), F.col("src").alias("nbr"), F.round("sigma_raw", 9).alias("sigma")))
    return both.withColumn("r", F.row_number().over(Window.partitionBy("t", "node").orderBy(F.desc("sigma"), "nbr"))).where("r <= 2").drop("r").withColumn("sigma", F.round("sigma", 6))


@query("SELECT t, src, dst, weight FROM edges ORDER BY weight DESC, t, src, dst LIMIT 20", "edges")
def top_edges(spark, d):
    return N.user_coactivity(spark, d).orderBy(F.desc("weight"), "t", "src", "dst").limit(20)


@query("SELECT event_type, coalesce((day(ts))::INT, -1) AS day, count(*) AS n, round(sum(value), 4) AS total, grouping(event_type)::INT AS g FROM events GROUP BY ROLLUP (event_type, day(ts))")
def events_rollup(spark, d):
    e = read(spark, d, "events").withColumn("day", F.dayofmonth("ts"))
    return e.rollup("event_type", "day").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"), F.grouping("event_type").cast("int").alias("g")).withColumn("day", F.coalesce("day", F.lit(-1)))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def orders_grouping_sets(spark, d):
    read(spark, d, "orders").createOrReplaceTempView("cf_orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM cf_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@query("SELECT event_type, coalesce((month(ts))::INT, -1) AS m, count(*) AS n FROM events GROUP BY CUBE (event_type, month(ts))")
def events_cube(spark, d):
    return read(spark, d, "events").withColumn("m", F.month("ts")).cube("event_type", "m").agg(F.count("*").alias("n")).withColumn("m", F.coalesce("m", F.lit(-1)))


@query("SELECT event_type, count(DISTINCT user_id) AS users, sum(DISTINCT user_id)::BIGINT AS id_sum FROM events GROUP BY event_type")
def distinct_users(spark, d):
    return read(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.sum_distinct("user_id").alias("id_sum"))


@query("")
def approx_users(spark, d):
    return read(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


@query("SELECT ((epoch_us(ts) // 1000000 - 1704067200) // 259200)::INT AS t, event_type, count(*) AS n FROM events GROUP BY ALL")
def events_tumbling(spark, d):
    w = F.window(F.col("ts"), "3 days", startTime=f"{N.ORIGIN % N.SNAPSHOT} seconds")
    e = read(spark, d, "events").groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"))
    return e.select(((F.unix_seconds("w.start") - N.ORIGIN) / N.SNAPSHOT).cast("int").alias("t"), "event_type", "n")


@query("SELECT w AS start, count(*) AS n FROM (SELECT unnest([(s // 86400) * 86400, (s // 86400 - 1) * 86400]) AS w FROM (SELECT epoch_us(ts) // 1000000 AS s FROM events)) GROUP BY w")
def events_sliding(spark, d):
    e = read(spark, d, "events").groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return e.select(F.unix_seconds("w.start").alias("start"), "n")


@query("""SELECT user_id, min(us) // 1000000 AS start, count(*) AS n FROM (SELECT user_id, us, sum(b) OVER (PARTITION BY user_id ORDER BY us, event_id) AS k FROM
(SELECT user_id, event_id, epoch_us(ts) AS us, (coalesce(epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id), 999999999999) >= 21600000000)::INT AS b FROM events)) GROUP BY user_id, k""")
def events_session(spark, d):
    e = read(spark, d, "events").groupBy(F.session_window("ts", "6 hours").alias("s"), "user_id").agg(F.count("*").alias("n"))
    return e.select("user_id", F.unix_seconds("s.start").alias("start"), "n")


@query("SELECT t, round(avg(n) OVER (ORDER BY t ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS mean_n FROM (SELECT t, count(DISTINCT cluster_id) AS n FROM clusters GROUP BY t)", "clusters")
def moving_cluster_count(spark, d):
    c = Base(spark, d).clusters().groupBy("t").agg(F.count_distinct("cluster_id").alias("n"))
    return c.select("t", F.round(F.avg("n").over(Window.orderBy("t").rowsBetween(-2, 0)), 6).alias("mean_n"))  # one row a snapshot


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")
def events_range_frame(spark, d):
    e = read(spark, d, "events").withColumn("s", N.seconds())
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)).alias("n"))


@query("SELECT node, min(t) AS first_t, max(t) AS last_t FROM (SELECT node, t, t - row_number() OVER (PARTITION BY node ORDER BY t) AS g FROM nodes) GROUP BY node, g", "edges")
def node_presence_islands(spark, d):
    n = Base(spark, d).nodes
    g = F.col("t") - F.row_number().over(Window.partitionBy("node").orderBy("t"))
    return n.withColumn("g", g).groupBy("node", "g").agg(F.min("t").alias("first_t"), F.max("t").alias("last_t")).drop("g")


@query("SELECT t, src, dst, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY t ORDER BY weight DESC, src, dst)::INT AS quarter FROM edges WINDOW w AS (PARTITION BY t ORDER BY weight DESC)", "edges")
def rank_cells(spark, d):
    w = Window.partitionBy("t").orderBy(F.desc("weight"))
    return N.user_coactivity(spark, d).select("t", "src", "dst", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.partitionBy("t").orderBy(F.desc("weight"), "src", "dst")).alias("quarter"))


@query("SELECT t, src, dst, weight FROM edges", "edges")
def edges_csv_roundtrip(spark, d):
    """The edge list through a CSV folder and back."""
    return storage.roundtrip(N.user_coactivity(spark, d), "csv")


@query("SELECT t, src AS node, dst AS nbr FROM edges UNION ALL SELECT t, dst, src FROM edges", "edges")
def adjacency_parse(spark, d):
    """Neighbour lists as text, one line a node, and parsed again."""
    from commflow.operators.similarity import both_ways

    lines = both_ways(N.user_coactivity(spark, d)).groupBy("t", "node").agg(F.collect_list("nbr").alias("nb"))
    lines = lines.select(F.concat_ws("\t", "t", "node", F.concat_ws(" ", "nb")).alias("line"))
    part = F.split("line", "\t")
    return lines.select(part[0].cast("int").alias("t"), part[1].cast("long").alias("node"), F.explode(F.split(part[2], " ")).alias("nbr")).withColumn("nbr", F.col("nbr").cast("long"))


@query("SELECT t, count(*) AS n FROM clusters GROUP BY t HAVING count(*) > (SELECT avg(k) FROM (SELECT count(*) AS k FROM clusters GROUP BY t))", "clusters")
def scalar_subquery_q(spark, d):
    Base(spark, d).clusters().createOrReplaceTempView("cf_c")
    return spark.sql("SELECT t, count(*) AS n FROM cf_c GROUP BY t HAVING count(*) > (SELECT avg(k) FROM (SELECT count(*) AS k FROM cf_c GROUP BY t))")


@query("SELECT c.t, c.cluster_id, m.node FROM (SELECT DISTINCT t, cluster_id FROM clusters) c, LATERAL (SELECT node FROM clusters x WHERE x.t = c.t AND x.cluster_id = c.cluster_id ORDER BY node DESC LIMIT 2) m", "clusters")
def lateral_top_members(spark, d):
    Base(spark, d).clusters().createOrReplaceTempView("cf_lat")
    return spark.sql("SELECT c.t, c.cluster_id, m.node FROM (SELECT DISTINCT t, cluster_id FROM cf_lat) c, LATERAL (SELECT node FROM cf_lat x WHERE x.t = c.t AND x.cluster_id = c.cluster_id ORDER BY node DESC LIMIT 2) m")


@query("SELECT role, next_role, count(*) AS n FROM (SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS next_role FROM conversations) WHERE next_role IS NOT NULL GROUP BY ALL")
def conversation_flow(spark, d):
    return N.conversation_flow(spark, d)


@query("SELECT page_id, lower(regexp_extract(url, '^https?://([^/]+)', 1)) AS host, length(url)::INT AS n, md5(url) AS h FROM pages")
def fn_string(spark, d):
    return read(spark, d, "pages").select("page_id", F.lower(F.regexp_extract("url", "^https?://([^/]+)", 1)).alias("host"), F.length("url").alias("n"), F.md5("url").alias("h"))


@query("SELECT o_orderkey, (year(o_orderdate))::INT AS y, (quarter(o_orderdate))::INT AS q, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days FROM orders")
def fn_date(spark, d):
    return read(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.datediff("o_orderdate", F.lit("1995-01-01")).alias("days"))


@query("SELECT c_custkey, round(sqrt(abs(c_acctbal)), 6) AS root, floor(c_acctbal)::BIGINT AS low, c_custkey % 7 AS m FROM customer")
def fn_math(spark, d):
    return read(spark, d, "customer").select("c_custkey", F.round(F.sqrt(F.abs("c_acctbal")), 6).alias("root"), F.floor("c_acctbal").alias("low"), F.pmod("c_custkey", F.lit(7)).alias("m"))


@query("SELECT o_orderkey, len(list_distinct(l))::INT AS n, coalesce(list_sum(list_filter(l, lambda x: x % 2 = 0)), 0)::BIGINT AS even_sum FROM (SELECT l_orderkey AS o_orderkey, list(l_partkey) AS l FROM lineitem GROUP BY l_orderkey)")
def fn_array(spark, d):
    a = read(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.collect_list("l_partkey").alias("l"))
    even = F.filter("l", lambda x: x % 2 == 0)
    return a.select("o_orderkey", F.size(F.array_distinct("l")).alias("n"), F.aggregate(even, F.lit(0).cast("long"), lambda s, x: s + x).alias("even_sum"))


@query("SELECT event_id, (props->>'k')::BIGINT AS k FROM events")
def fn_json(spark, d):
    return read(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 4) AS norm FROM embeddings")
def fn_vector(spark, d):
    return read(spark, d, "embeddings").select("vec_id", F.round(F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))), 4).alias("norm"))


@query("SELECT user_id, ('0x' || substr(md5(user_id::VARCHAR), 1, 8))::BIGINT AS h, bit_count(user_id)::INT AS bits FROM (SELECT DISTINCT user_id FROM events)")
def fn_hash(spark, d):
    return read(spark, d, "events").select("user_id").distinct().select("user_id", F.conv(F.substring(F.md5(F.col("user_id").cast("string")), 1, 8), 16, 10).cast("long").alias("h"), F.bit_count("user_id").alias("bits"))
