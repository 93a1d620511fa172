"""Window functions over triples and per-batch series."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..vocab import TYPE
from .reports import count_by


def rank_classes(df: DataFrame) -> DataFrame:
    """o, n, rnk of every class; the counts are few rows, which one task ranks."""
    counts = count_by(df.filter(F.col("p") == TYPE), "o")
    return counts.withColumn("rnk", F.rank().over(Window.orderBy(F.desc("n"))).cast("long"))


def tile(df: DataFrame, n: int, order: str | Column) -> DataFrame:
    """n equal runs of rows by their order, in one task: for schemas. Instances are tiled by ranges of their ids, see workload.partition."""
    return df.withColumn("tile", F.ntile(n).over(Window.orderBy(order)))


def running_total(per_batch: DataFrame, value: str, alias: str) -> DataFrame:
    """Rows of one per batch."""
    w = Window.orderBy("batch_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return per_batch.select("batch_id", F.sum(value).over(w).alias(alias))


def growth(per_batch: DataFrame, value: str) -> DataFrame:
    """Difference to the batch before, 0 for the first."""
    return per_batch.select("batch_id", F.coalesce(F.col(value) - F.lag(value).over(Window.orderBy("batch_id")), F.lit(0)).alias("delta"))


def growth_factor(reports: DataFrame, value: str = "t_total_ms") -> DataFrame:
    w = Window.partitionBy("run_id").orderBy("batch_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return reports.select("run_id", (F.last_value(value).over(w) / F.first_value(value).over(w)).alias("factor")).distinct()


def moving_avg(reports: DataFrame, value: str = "t_saturate_ms", k: int = 3) -> DataFrame:
    w = Window.partitionBy("run_id").orderBy("batch_id").rowsBetween(1 - k, 0)
    return reports.select("run_id", "batch_id", F.avg(value).over(w).alias("mean"))


def recent_events(events: DataFrame, seconds: int = 3600) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-seconds, 0)
    return events.select("event_id", "user_id", F.count("*").over(w).alias("n"))
