"""Live networks with Structured Streaming."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from commflow.operators.density import density_clusters
from commflow.operators.similarity import structural_similarity
from commflow.operators.smoothing import GAP
from commflow.plans.engine import connected
from commflow.sources.networks import nodes_of

EVENTS = T.StructType(
    [
        T.StructField("event_id", T.LongType()),
        T.StructField("ts", T.TimestampType()),
        T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("props", T.StringType()),
    ]
)


def event_stream(spark: SparkSession, folder: str, files: int = 1) -> DataFrame:
    """Events from Parquet files as they arrive."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(folder)


def windowed_counts(events: DataFrame, window: str = "3 days", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Events, and about how many users, by window and type; late events within the watermark count."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    out = events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.approx_count_distinct("user_id").alias("users"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n", "users")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    """Sessions of each user."""
    out = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n"))
    return out.select(F.col("s.start").alias("start"), F.col("s.end").alias("end"), "user_id", "n")


def deduplicated(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event once, as long as repeats come within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


class SnapshotKeeper:
    """Adds snapshots one by one: each new one is smoothed against the stored values of the last.

    State is a Parquet folder for every snapshot; a batch that comes again
    finds its folder and is skipped. ``follow`` goes on to clusters, their
    mapping to the snapshot before, and stages. The threshold is fixed; searching
    it for each snapshot is what ``evolve`` does.
    """

    def __init__(self, folder: str, alpha: float = 0.8, eps: float = 0.4, mu: int = 2):
        self.folder, self.alpha, self.eps, self.mu = folder, alpha, eps, mu

    def path(self, t: int) -> str:
        """Where snapshot t is stored."""
        return f"{self.folder}/smooth/snapshot={t}"

    def _has(self, spark: SparkSession, t: int) -> bool:
        return self._stored(spark, self.path(t))

    def _stored(self, spark: SparkSession, folder: str) -> bool:
        jvm = spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{folder}/_SUCCESS")
        return path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path)

    def follow(self, edges: DataFrame, t: int) -> DataFrame:
        """(t, c_prev, c_cur, stage) of the step to snapshot t; adds the snapshot, its clusters and stages where they are not stored."""
        spark = edges.sparkSession
        smooth, done = self.add(edges, t), f"{self.folder}/stages/snapshot={t}"
        if self._stored(spark, done):
            return spark.read.parquet(done)
        density_clusters(smooth, self.eps, self.mu).write.mode("overwrite").parquet(f"{self.folder}/clusters/snapshot={t}")
        if self._has(spark, t - 1):
            both = [spark.read.parquet(f"{self.folder}/clusters/snapshot={k}") for k in (t - 1, t)]
            clusters = both[0].unionByName(both[1])
            links = [spark.read.parquet(self.path(k)).select(F.lit(k).alias("t"), "src", "dst", F.lit(1.0).alias("weight")) for k in (t - 1, t)]
            edges = links[0].unionByName(links[1])
            result = connected(edges, nodes_of(edges), clusters).stages
        else:
            none = F.lit(None).cast("long")
            result = spark.read.parquet(f"{self.folder}/clusters/snapshot={t}").select("t", none.alias("c_prev"), F.col("cluster_id").alias("c_cur"), F.lit("forming").alias("stage")).distinct()
        result.write.mode("overwrite").parquet(done)
        return spark.read.parquet(done)

    def add(self, edges: DataFrame, t: int) -> DataFrame:
        """Smooth and store snapshot t of edges(src, dst)."""
        spark = edges.sparkSession
        if not self._has(spark, t):
            now = structural_similarity(edges.select(F.lit(t).alias("t"), "src", "dst"))
            if self._has(spark, t - 1):
                before = spark.read.parquet(self.path(t - 1))
                was = before.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
                rows = now.join(before.select("src", "dst", F.col("stored").alias("prev")), ["src", "dst"], "left")
                for end in ("src", "dst"):
                    rows = rows.join(was.select(F.col("node").alias(end), F.lit(1).alias(f"was_{end}")), end, "left")
                old = F.when(F.col("was_src").isNotNull() & F.col("was_dst").isNotNull(), 0.0).otherwise(self.eps - GAP)
                prev = F.coalesce("prev", old)
                now = rows.withColumn("stored", self.alpha * (F.col("sigma_raw") - prev) + prev)
            else:
                now = now.withColumn("stored", F.col("sigma_raw"))
            now.select("src", "dst", "sigma_raw", "stored").write.mode("overwrite").parquet(self.path(t))
        return spark.read.parquet(self.path(t)).select(F.lit(t).alias("t"), "src", "dst", "sigma_raw", F.round("stored", 9).alias("sigma_s"))


def evolve_stream(cells: DataFrame, keeper: SnapshotKeeper, checkpoint: str):
    """Feed a stream of (t, bucket, event_type, node), one snapshot a batch, into the keeper."""
    from commflow.sources.networks import pairs_within

    def close(batch: DataFrame, _: int) -> None:
        for t in sorted(r["t"] for r in batch.select("t").distinct().collect()):  # snapshots of one batch
            members = batch.where(F.col("t") == t).distinct()
            keeper.follow(pairs_within(members, ["t", "bucket", "event_type"]), t)

    return cells.writeStream.foreachBatch(close).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
