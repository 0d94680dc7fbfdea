"""Connected components of a graph held as a table of edges."""

from __future__ import annotations

import os
import tempfile
import threading
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def ensure_checkpoint_folder(spark) -> None:
    """Use the session's shared folder; set one only where it has none."""
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not (context.master == "local" or context.master.startswith("local[")):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors see")
        context.setCheckpointDir(named or "file://" + os.path.join(tempfile.gettempdir(), "checkpoints"))


_open = threading.local()


@contextmanager
def passing() -> Iterator[None]:
    """What is ``kept`` within is deleted at the end."""
    outer, _open.tables = getattr(_open, "tables", None), []
    try:
        yield
    finally:
        tables, _open.tables = _open.tables, outer
        release(*tables)


def kept(df: DataFrame) -> DataFrame:
    """``df`` as compressed Parquet in the session's checkpoint folder: cuts the lineage like a checkpoint, and ``release`` deletes it."""
    spark = df.sparkSession
    ensure_checkpoint_folder(spark)
    path = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/kept-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.kept_at = path
    if getattr(_open, "tables", None) is not None:
        _open.tables.append(out)
    return out


def release(*tables: DataFrame) -> None:
    """Delete tables from ``kept`` that nothing will read again; the driver's collected garbage lets Spark drop finished shuffles."""
    for table in tables:
        context = table.sparkSession.sparkContext
        path = context._jvm.org.apache.hadoop.fs.Path(table.kept_at)
        path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)
    if tables:
        context._jvm.System.gc()


#: Edges up to which one task holds them all; the result is the same either way.
ONE_TASK_EDGES = 200_000


def least_reached(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """For each of n places the least place it reaches over the ties a-b."""
    label = np.arange(n)
    while True:
        old = label.copy()
        least = np.minimum(label[a], label[b])
        np.minimum.at(label, a, least)
        np.minimum.at(label, b, least)
        label = label[label]
        if (old == label).all():
            return label


def _in_one_task(edges: DataFrame, k: list[str]) -> DataFrame:
    """(keys, node, component) of a few edges (keys, u, v)."""

    def solve(frame: pd.DataFrame) -> pd.DataFrame:
        out = []
        for key, part in frame.groupby(k, sort=False) if k else [((), frame)]:
            nodes, ends = np.unique(np.concatenate([part["u"], part["v"]]), return_inverse=True)
            label = least_reached(ends[: len(part)], ends[len(part) :], len(nodes))
            out.append(pd.DataFrame(dict(zip(k, key, strict=True)) | {"node": nodes, "component": nodes[label]}))
        return pd.concat(out)

    kinds = {f.name: f.dataType.simpleString() for f in edges.schema.fields}
    schema = ", ".join([*(f"`{c}` {kinds[c]}" for c in k), f"node {kinds['v']}", f"component {kinds['v']}"])
    return edges.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(lambda f: solve(f.drop(columns="one")), schema)


def components(edges: DataFrame, keys: tuple[str, ...] = (), a: str = "src", b: str = "dst") -> DataFrame:
    """(keys, node, component): every node that has an edge, with the least node it reaches.

    Edges are rewritten in turns: each node's larger neighbours are tied to its
    least one, then each node's smaller neighbours are; both keep what is
    connected and shrink a path to a star in a number of rounds that grows with
    the logarithm of its length. Few edges are solved in one task instead. ``keys`` part the table into separate graphs,
    all of which run at once. Each round is kept until the next one is.
    """
    spark = edges.sparkSession
    ensure_checkpoint_folder(spark)
    k = list(keys)
    on = lambda frame: frame.select(*k, F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct()
    now = kept(on(edges.select(*k, F.col(a).alias("u"), F.col(b).alias("v"))))
    if now.count() <= ONE_TASK_EDGES:
        return _in_one_task(now, k)
    before = None
    while True:
        # larger neighbours of every node go to the least one of its neighbourhood
        both = now.unionByName(now.select(*k, F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy(*k, "u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
        large = both.where("v > u").join(least, [*k, "u"]).select(*k, F.col("v").alias("u"), F.col("m").alias("v"))
        large = on(large)
        # smaller neighbours, and the node itself, go to its least neighbour
        least = large.groupBy(*k, "u").agg(F.min("v").alias("m"))
        small = large.join(least, [*k, "u"]).select(*k, F.col("v").alias("u"), F.col("m").alias("v"))
        small = on(small.unionByName(least.select(*k, "u", F.col("m").alias("v"))))
        last, now = now, kept(small)
        release(last)
        state = tuple(now.agg(F.count("*"), F.sum(F.xxhash64(*k, "u", "v").cast("decimal(38,0)"))).first())
        if state == before:
            break
        before = state
    roots = now.select(*k, F.col("v").alias("node")).distinct()
    return now.select(*k, F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots.withColumn("component", F.col("node")))
