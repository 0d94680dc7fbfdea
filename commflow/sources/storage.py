"""Edge lists in files of several formats, below the session's shared folder."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from commflow.operators.components import ensure_checkpoint_folder

EDGES = "t int, src long, dst long, weight double"


def fresh_path(spark: SparkSession, name: str) -> str:
    """A path that no other run uses."""
    ensure_checkpoint_folder(spark)
    return f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}-{uuid.uuid4().hex}"


def roundtrip(edges: DataFrame, kind: str) -> DataFrame:
    """Edges written as csv, json, orc or parquet and read back."""
    path, options = fresh_path(edges.sparkSession, f"edges-{kind}"), {"header": True} if kind == "csv" else {}
    edges.select("t", "src", "dst", "weight").write.format(kind).options(**options).save(path)
    return edges.sparkSession.read.format(kind).schema(EDGES).options(**options).load(path)


def text_roundtrip(edges: DataFrame) -> DataFrame:
    """(t, src, dst) as lines of text, an edge a line, and parsed again."""
    path = fresh_path(edges.sparkSession, "edges-text")
    edges.select(F.concat_ws(" ", "t", "src", "dst")).write.text(path)
    part = F.split("value", " ")
    return edges.sparkSession.read.text(path).select(part[0].cast("int").alias("t"), part[1].cast("long").alias("src"), part[2].cast("long").alias("dst"))


def write_snapshots(edges: DataFrame, path: str) -> None:
    """A folder for each snapshot; those of ``edges`` are replaced, others stay."""
    edges.repartition("t").write.partitionBy("t").option("partitionOverwriteMode", "dynamic").mode("overwrite").parquet(path)


def write_buckets(edges: DataFrame, table: str, buckets: int = 16) -> DataFrame:
    """Edges as a table bucketed and sorted by pair, so that joins on pairs over time shuffle nothing."""
    edges.write.bucketBy(buckets, "src", "dst").sortBy("src", "dst").mode("overwrite").saveAsTable(table)
    return edges.sparkSession.table(table)
