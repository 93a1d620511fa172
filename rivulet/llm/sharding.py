"""Uniform shuffle into shards of exact sizes by a hypergeometric communication matrix.

Rows lie in partitions, here those of a staged table. Shard sizes are fixed beforehand, at most one row apart. The matrix
of rows that each partition sends to each shard is drawn exactly as a uniform shuffle would have it: partition by partition a multivariate
hypergeometric draw from what the shards still take. Within a partition, every batch of rows draws its part of the partition's counts in the
same way and permutes it over its rows, so a partition is never held whole. After the exchange each shard is permuted again:
rows carry a random number, go to one of its equal ranges, and are ordered in it. Everything random follows from
the seed, the partition and the row's place in it, so a task that runs again deals the same rows the same way.

Only the row counts of the partitions reach the driver, which draws the matrix, partitions times shards numbers; each partition's row of it travels ahead of the partition's rows.

Defined cases: null or empty texts, null and repeated ids, repeated rows are rows like others; fewer rows than shards leave
some shards empty; an empty table gives no rows; all columns of the input pass, those named like the added ones excepted.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import staged

SHARDS, SEED, BUCKET_ROWS, LARGE = 16, 20_240_601, 50_000, 900_000_000
ADDED = ("shard", "slot")


def shard_sizes(rows: int, shards: int = SHARDS) -> np.ndarray:
    """Rows of every shard: at most one apart."""
    return np.full(shards, rows // shards, np.int64) + (np.arange(shards) < rows % shards)


def _hypergeometric(rng: np.random.Generator, good: int, bad: int, drawn: int) -> int:
    """One draw; beyond the generator's range by the inverse of the distribution, walked from its mode outward."""
    if drawn == 0 or good == 0:
        return 0
    if bad == 0:
        return drawn
    if good + bad < LARGE:
        return int(rng.hypergeometric(good, bad, drawn))
    from math import exp, lgamma

    low, high = max(0, drawn - bad), min(good, drawn)
    mode = min(high, max(low, (good + 1) * (drawn + 1) // (good + bad + 2)))
    log_choose = lambda n, k: lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1)
    p = exp(log_choose(good, mode) + log_choose(bad, drawn - mode) - log_choose(good + bad, drawn))
    u, down, up, pd, pu = rng.random() - p, mode, mode, p, p
    while u > 0 and (down > low or up < high):
        if up < high:
            pu *= (good - up) / (up + 1) * (drawn - up) / (bad - drawn + up + 1)
            up += 1
            u -= pu
            if u <= 0:
                return up
        if down > low:
            pd *= down / (good - down + 1) * (bad - drawn + down) / (drawn - down + 1)
            down -= 1
            u -= pd
            if u <= 0:
                return down
    return mode


def draw_counts(rng: np.random.Generator, left: np.ndarray, drawn: int) -> np.ndarray:
    """How many of `drawn` rows go to each shard that still takes left[shard]."""
    counts, rest = np.zeros(len(left), np.int64), int(left.sum())
    for j, n in enumerate(left.tolist()):
        rest -= n
        counts[j] = _hypergeometric(rng, n, rest, drawn)
        drawn -= int(counts[j])
    return counts


def communication_matrix(partition_rows: list[int], shards: int = SHARDS, seed: int = SEED) -> np.ndarray:
    """Rows that each partition sends to each shard."""
    rng, left = np.random.default_rng(seed), shard_sizes(sum(partition_rows), shards)
    out = np.zeros((len(partition_rows), shards), np.int64)
    for i, n in enumerate(partition_rows):
        out[i] = draw_counts(rng, left, n)
        left -= out[i]
    return out


def dealt(df: DataFrame, shards: int = SHARDS, seed: int = SEED) -> DataFrame:
    """df with shard and slot: a uniformly random order, gapless from 0 in every shard, whose sizes are at most one row apart."""
    own = [c for c in df.columns if c not in ADDED]
    # The table is written by partition, so the number and order of its rows stay the same for whoever reads it again.
    rows = staged(df.select(*own, F.spark_partition_id().alias("__part"), F.monotonically_increasing_id().alias("__place")))
    found = sorted((r["__part"], r["n"]) for r in rows.groupBy("__part").agg(F.count("*").alias("n")).collect())
    matrix = communication_matrix([n for _, n in found], shards, seed)
    # Each partition's row of the matrix goes ahead of its rows through the exchange, so no task gets the matrix.
    plan = df.sparkSession.createDataFrame([(part, -1, counts.tolist()) for (part, _), counts in zip(found, matrix)], "__part int, __place bigint, __counts array<bigint>")
    led = rows.withColumn("__counts", F.lit(None).cast("array<bigint>")).unionByName(plan, allowMissingColumns=True)
    at, size = len(own), len(own) + 2

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Batches of one partition after another, in the order of their rows."""
        left, rng = None, None
        for batch in batches:
            parts, places = batch.column(at).to_numpy(), batch.column(at + 1).to_numpy()
            shard, random = np.empty(len(parts), np.int32), np.empty(len(parts), np.int64)
            heads = np.flatnonzero(places < 0)
            edges = np.unique(np.concatenate([[0], heads, heads + 1, [len(parts)]]))
            for a, b in zip(edges, edges[1:]):
                if places[a] < 0:
                    left, rng = np.array(batch.column(size)[int(a)].as_py(), np.int64), np.random.default_rng([seed, int(parts[a])])
                    continue
                counts = draw_counts(rng, left, int(b - a))
                left -= counts
                shard[a:b] = rng.permutation(np.repeat(np.arange(shards, dtype=np.int32), counts))
                random[a:b] = rng.integers(0, 1 << 62, b - a)
            made = pa.RecordBatch.from_arrays([*batch.columns[:size], pa.array(shard), pa.array(random)], names=[*batch.schema.names[:size], "__shard", "__random"])
            yield made.filter(pa.array(places >= 0))

    schema = T.StructType([*rows.schema.fields, T.StructField("__shard", T.IntegerType()), T.StructField("__random", T.LongType())])
    # A partition's rows lie in one task, in order: the exchange is by its number, the sort by place.
    sent = led.repartition(max(1, len(found)), "__part").sortWithinPartitions("__part", "__place").mapInArrow(assign, schema)
    sent = staged(sent.withColumn("__bucket", (F.col("__random") / F.lit(float(1 << 62)) * max(1, -(-sum(n for _, n in found) // (shards * BUCKET_ROWS)) * 4)).cast("int")))
    before = Window.partitionBy("__shard").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = sent.groupBy("__shard", "__bucket").agg(F.count("*").alias("n")).select("__shard", "__bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("__base"))
    rank = F.row_number().over(Window.partitionBy("__shard", "__bucket").orderBy("__random", "__part", "__place"))
    ranked = sent.withColumn("__rank", rank).join(base, ["__shard", "__bucket"])
    return ranked.select(*own, F.col("__shard").alias("shard"), (F.col("__base") + F.col("__rank") - 1).cast("long").alias("slot"))
