"""Aggregations over triples and reports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import key_of, kind_of
from ..vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY, TYPE


def keyed(df: DataFrame) -> DataFrame:
    return df.select(kind_of().alias("kind"), key_of().alias("key"))


def count_by(df: DataFrame, *columns: str) -> DataFrame:
    return df.groupBy(*columns).agg(F.count("*").alias("n"))


def distinct_keys(df: DataFrame) -> DataFrame:
    return keyed(df).groupBy("kind").agg(F.countDistinct("key").alias("n"))


def approx_subjects(df: DataFrame) -> DataFrame:
    return df.groupBy("p").agg(F.approx_count_distinct("s").alias("n"))


def types_of(df: DataFrame) -> DataFrame:
    """s, classes: the resource's classes in order, as one text."""
    return df.filter(F.col("p") == TYPE).groupBy("s").agg(F.array_join(F.sort_array(F.collect_set("o")), ",").alias("classes"))


def schema_kinds(schema: DataFrame) -> DataFrame:
    return schema.agg(*(F.coalesce(F.bool_or(F.col("p") == p), F.lit(False)).alias(name) for name, p in (("sp", SUBPROPERTY), ("dom", DOMAIN), ("rng", RANGE), ("sc", SUBCLASS))))


def grouping_sets(df: DataFrame) -> DataFrame:
    """Counts by kind and key, by kind, and of all; gid tells which."""
    keyed(df).createOrReplaceTempView("__keyed")
    return df.sparkSession.sql("SELECT kind, key, count(*) AS n, CAST(grouping_id(kind, key) AS INT) AS gid FROM __keyed GROUP BY GROUPING SETS ((kind, key), (kind), ())")


def rollup(df: DataFrame) -> DataFrame:
    return keyed(df).rollup("kind", "key").agg(F.count("*").alias("n"))


def cube(entries: DataFrame) -> DataFrame:
    """Stored rows by batch and kind in all combinations, -1 and all standing for any; entries: manifest rows."""
    return entries.cube("batch_id", "kind").agg(F.sum("n_rows").alias("n")).select(F.coalesce("batch_id", F.lit(-1).cast("long")).alias("batch_id"), F.coalesce("kind", F.lit("all")).alias("kind"), "n")


def kinds_wide(entries: DataFrame) -> DataFrame:
    return entries.groupBy("batch_id").pivot("kind", ["o", "p"]).agg(F.sum("n_rows"))


def top_classes(df: DataFrame, k: int) -> DataFrame:
    return count_by(df.filter(F.col("p") == TYPE), "o").orderBy(F.desc("n"), "o").limit(k)


def sample_triples(df: DataFrame, n: int) -> DataFrame:
    """n triples by hash order: the same ones each time."""
    return df.orderBy(F.md5(F.concat_ws("|", "s", "p", "o")), "s", "p", "o").limit(n)


def summarize(reports: DataFrame, t: str = "t_total_ms") -> DataFrame:
    return reports.agg(F.avg(t).alias("avg"), F.percentile_approx(t, 0.5).alias("median"), F.min(t).alias("min"), F.max(t).alias("max"), F.stddev(t).alias("stddev"))
