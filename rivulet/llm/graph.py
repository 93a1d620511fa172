"""Connected components of an edge table by alternating large-star and small-star rounds.

Each round is two aggregations with a join each; nothing but two numbers per round reaches the driver, and every
round's edges are a written table. A hub's edges meet in joins only, which adaptive execution splits.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_staged, staged


def _lowest(edges: DataFrame) -> DataFrame:
    """edges (a, b) with low: the lowest of a and all b."""
    low = edges.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("low"))
    return edges.join(low.withColumnRenamed("a", "n"), F.col("a") == F.col("n")).drop("n")


def _round(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    large = _lowest(both).filter("b > a").select(F.col("b").alias("a"), F.col("low").alias("b")).distinct()
    small = _lowest(large)
    star = small.filter("b <> low").select(F.col("b").alias("a"), F.col("low").alias("b"))
    return star.unionByName(small.select("a", F.col("low").alias("b"))).distinct()


def components(edges: DataFrame) -> DataFrame:
    """node, label (the lowest node it reaches) for every node of an edge; edges: columns a, b of one orderable type, in any order, loops and repeats allowed."""
    edges = staged(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())

    def state(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count("*"), F.sum(F.pmod(F.xxhash64("a", "b"), F.lit(1 << 40)))).first())

    now = state(edges)
    while now[0]:
        was, before = now, edges
        edges = staged(_round(before))
        drop_staged(before)
        now = state(edges)
        if now == was:
            break
    return edges.select(F.col("a").alias("node"), F.col("b").alias("label")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("label")).distinct())
