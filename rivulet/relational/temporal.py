"""Joins of batches with schema versions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def asof_version(batches: DataFrame, versions: DataFrame) -> DataFrame:
    """batch_id, version: the newest schema version that isn't later; versions (version) are few rows, one per batch that brought schema."""
    return batches.join(versions.select("version").distinct(), F.col("version") <= F.col("batch_id")).groupBy("batch_id").agg(F.max("version").alias("version"))


def latest(validity: DataFrame) -> DataFrame:
    """p, version, n: of each kind of schema triples the newest version that brought some, and how many."""
    counts = validity.groupBy("p", "version").agg(F.count("*").alias("m"))
    return counts.groupBy("p").agg(F.max("version").alias("version"), F.max_by("m", "version").alias("n"))


def valid_schema(batches: DataFrame, validity: DataFrame) -> DataFrame:
    """batch_id with every schema triple (s, p, o, valid_from) that is known by then."""
    return batches.join(validity, F.col("batch_id") >= F.col("valid_from")).select("batch_id", "s", "p", "o")
