"""Operator 9: mixing sources to target weights.

Sizes are words. Each source's texts, in a fixed pseudorandom order, are packed
into blocks of ``block_words`` words. Sources get quotas of blocks from their
weights; no source may be taken more than ``max_repeats`` times. Output shards
draw multinomial counts of blocks, source by source, from the quotas that are
left, so that the shards together meet every quota. A source's slots count up
through its blocks under a pseudorandom permutation, another one for each pass,
and blocks are joined to slots by number.

Null text has size 0 and is taken 0 times; so is a text without words. A null
source is a source of its own, last in order. A source without words has target
0. Rows are packed and taken one by one, equal ids and equal rows too; a null id
is a row like any other. An empty table gives an empty result. Extra columns are
ignored. All draws follow from the seed, so reruns agree.

Texts are read once, for their sizes; only ids, sources, sizes and a hash of the
text go on. No source gathers in one task: offsets come from sums over small
buckets of each source, whose number grows with the table. The driver holds one
row for each source, and draws for at most ``GROUPS`` groups of shards; each
group's own shards (of ``shard_blocks`` blocks) are drawn by a task.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.llm.shared import discard, stored

WEIGHTS = (5, 2, 1)
#: Groups of shards that the driver draws for.
GROUPS = 256


def text_size(text: str = "text") -> F.Column:
    """Words of a text; 0 for null."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def targets(sizes: dict[str | None, int], share: float = 1.5, max_repeats: float = 2.0, weights: tuple = WEIGHTS) -> dict[str | None, float]:
    """Target of each source: weights by code-point order, null last; what exceeds a cap is shared again."""
    order = sorted((s for s in sizes if s is not None), key=lambda s: s.encode("utf-8", "surrogatepass")) + [None] * (None in sizes)
    weight = {s: weights[k % len(weights)] for k, s in enumerate(order)}
    left, free, out = share * sum(sizes.values()), list(order), {}
    while free:
        unit = left / sum(weight[s] for s in free)
        full = [s for s in free if unit * weight[s] > max_repeats * sizes[s]]
        if not full:
            return out | {s: unit * weight[s] for s in free}
        for s in full:
            out[s] = max_repeats * sizes[s]
            left -= out[s]
        free = [s for s in free if s not in full]
    return out


def shard_counts(quotas: np.ndarray, shard_blocks: int, seed: int) -> np.ndarray:
    """Blocks of each source in each shard: multinomial draws from what the quotas leave."""
    rng = np.random.Generator(np.random.PCG64(seed))
    left, rows = quotas.astype(np.int64).copy(), []
    while left.sum():
        todo, drawn = int(min(shard_blocks, left.sum())), np.zeros_like(left)
        while todo:
            rest = left - drawn
            new = np.minimum(rng.multinomial(todo, rest / rest.sum()), rest)
            drawn += new
            todo -= int(new.sum())
        rows.append(drawn)
        left -= drawn
    return np.array(rows, np.int64).reshape(-1, len(quotas))


def permuted(k: np.ndarray, n: np.ndarray, key: np.ndarray) -> np.ndarray:
    """Place of k under a pseudorandom permutation of 0..n-1 chosen by key.

    A four-round network over the next even number of bits, walked until it
    falls below n.
    """
    bits = np.maximum(1, (np.ceil(np.log2(np.maximum(n, 2))).astype(np.int64) + 1) // 2).astype(np.uint64)
    mask = (np.uint64(1) << bits) - np.uint64(1)
    x, n64 = k.astype(np.uint64), n.astype(np.uint64)
    todo = np.ones(len(x), bool)
    while todo.any():
        b, m, q, y = bits[todo], mask[todo], key[todo].astype(np.uint64), x[todo]
        left, right = y >> b, y & m
        for r in range(4):
            z = right ^ (q + np.uint64(0x9E3779B97F4A7C15 * (r + 1) & (1 << 64) - 1))
            z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            left, right = right, left ^ ((z ^ (z >> np.uint64(31))) & m)
        x[todo] = (left << b) | right
        todo = x >= n64
    return x.astype(np.int64)


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source, q_source (never null), q_size and a hash of the text of every row, stored."""
    kind = F.struct(F.col("source").isNull().alias("n"), F.coalesce("source", F.lit("")).alias("s"))
    return stored(docs.select("doc_id", "source", kind.alias("q_source"), text_size().alias("q_size"), F.xxhash64("text").alias("q_text")), "mix-sizes")


def packed(rows: DataFrame, bucket_rows: int = 20_000) -> DataFrame:
    """``sized`` rows with q_start: where the text begins among its source's words. Stored."""
    buckets = max(256, -(-rows.count() // bucket_rows))
    rows = rows.withColumn("q_bucket", F.pmod(F.xxhash64("doc_id", "q_text"), F.lit(buckets)))
    sums = rows.groupBy("q_source", "q_bucket").agg(F.sum("q_size").alias("q_sum"))
    before = lambda w: F.coalesce(F.sum("q_sum").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    base = sums.withColumn("q_base", before(Window.partitionBy("q_source").orderBy("q_bucket"))).drop("q_sum")
    inside = Window.partitionBy("q_source", "q_bucket").orderBy("doc_id", "q_text")
    first = F.coalesce(F.sum("q_size").over(inside.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = rows.join(base, ["q_source", "q_bucket"]).withColumn("q_start", F.col("q_base") + first)
    return stored(placed.drop("q_base", "q_bucket", "q_text"), "mix-places")


def plan(rows: DataFrame, block_words: int, shard_blocks: int, seed: int, **limits) -> tuple[DataFrame, DataFrame]:
    """(sources with size and target, draws with shard, source, first slot and slots)."""
    spark = rows.sparkSession
    sizes = {r["source"]: r["n"] for r in rows.groupBy("source").agg(F.sum("q_size").alias("n")).toLocalIterator()}  # one row for each source
    wanted = targets(sizes, **limits)
    names = [s for s in sorted(sizes, key=lambda s: (s is None, (s or "").encode("utf-8", "surrogatepass")))]
    blocks = np.array([-(-sizes[s] // block_words) for s in names], np.int64)
    quotas = np.array([round(wanted[s] / sizes[s] * b) if sizes[s] else 0 for s, b in zip(names, blocks, strict=True)], np.int64)
    shards = -(-int(quotas.sum()) // shard_blocks)
    in_group = -(-shards // GROUPS) or 1  # shards of a group
    drawn = shard_counts(quotas, in_group * shard_blocks, seed) if len(names) else np.zeros((0, 0), np.int64)
    starts = np.cumsum(drawn, axis=0) - drawn
    info = spark.createDataFrame([(s, sizes[s], float(wanted[s])) for s in names], "source string, source_size long, target double")
    groups = spark.createDataFrame([(g, x.tolist(), y.tolist()) for g, (x, y) in enumerate(zip(drawn, starts, strict=True))], "number long, counts array<long>, starts array<long>")

    def draw(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for g, count, start in zip(frame["number"], frame["counts"], frame["starts"], strict=True):
                own = shard_counts(np.asarray(count, np.int64), shard_blocks, seed + 1 + int(g))
                first = np.cumsum(own, axis=0) - own + np.asarray(start, np.int64)
                shard, k = np.nonzero(own)
                yield pd.DataFrame({"shard": g * in_group + shard, "k": k, "first": first[shard, k], "slots": own[shard, k], "blocks": blocks[k], "source": [names[x] for x in k]})

    spread = groups.repartition(min(max(1, len(drawn)), int(spark.conf.get("spark.sql.shuffle.partitions"))), "number")
    draws = spread.mapInPandas(draw, "shard long, k long, first long, slots long, blocks long, source string")
    return info, stored(draws, "mix-draws")


def slots(draws: DataFrame, seed: int) -> DataFrame:
    """One row for each slot: shard, q_source, pass and block."""

    def place(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            slot, n = f["slot"].to_numpy(np.int64), f["blocks"].to_numpy(np.int64)
            turn = slot // n
            key = f["k"].to_numpy(np.int64) * 1_000_003 + turn * 7_919 + seed
            yield f[["shard", "n", "s"]].assign(pass_no=turn, block=permuted(slot % n, n, key))

    each = draws.select("shard", "k", "blocks", F.col("source").isNull().alias("n"), F.coalesce("source", F.lit("")).alias("s"), F.explode(F.sequence("first", F.col("first") + F.col("slots") - 1)).alias("slot"))
    placed = each.mapInPandas(place, "shard long, n boolean, s string, pass_no long, block long")
    return placed.select("shard", "pass_no", "block", F.struct("n", "s").alias("q_source"))


def mixed_rows(docs: DataFrame, block_words: int = 128, shard_blocks: int = 8192, seed: int = 17, **limits) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(sources, every row with its place, the mix): rows of the mix are runs of words of ``docs`` rows.

    The mix has doc_id, q_source, q_start (which name the row), q_size, shard,
    pass_no, block, from_word (counted from 0 in the text) and words.
    """
    rows = sized(docs.select("doc_id", "text", "source"))
    info, draws = plan(rows, block_words, shard_blocks, seed, **limits)
    places = packed(rows)
    discard(rows)
    last = F.floor((F.col("q_start") + F.col("q_size") - 1) / block_words).cast("long")
    spread = places.drop("source").where("q_size > 0").withColumn("block", F.explode(F.sequence(F.floor(F.col("q_start") / block_words).cast("long"), last)))
    from_word = F.greatest(F.lit(0), F.col("block") * block_words - F.col("q_start"))
    end_word = F.least(F.col("q_size"), (F.col("block") + 1) * block_words - F.col("q_start"))
    mix = spread.join(slots(draws, seed).hint("merge"), ["q_source", "block"])  # as many slots as blocks: not to be broadcast
    mix = mix.withColumn("from_word", from_word).withColumn("words", end_word - from_word)
    return info, places, mix


def pieces(docs: DataFrame, **settings) -> tuple[DataFrame, DataFrame]:
    """(sources, the mix) of ``mixed_rows``."""
    info, _, mix = mixed_rows(docs, **settings)
    return info, mix.drop("q_source", "q_start")


def taken(docs: DataFrame, **settings) -> DataFrame:
    """doc_id, size, source_size, target and taken of every row."""
    info, places, mix = mixed_rows(docs, **settings)
    sums = mix.groupBy("q_source", "q_start").agg(F.sum("words").alias("taken")).withColumn("some", F.lit(True))
    rows = places.withColumn("some", F.col("q_size") > 0).join(sums, ["q_source", "q_start", "some"], "left")
    rows = rows.join(F.broadcast(info.withColumnRenamed("source", "of")), F.col("source").eqNullSafe(F.col("of")))
    return rows.select("doc_id", F.col("q_size").alias("size"), "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))
