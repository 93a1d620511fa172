"""The index: which files of which batch hold triples of a key, and how many."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from .layout import stored

ENTRIES = "kind string, key string, bucket string, path string, n_rows bigint, n_entailed bigint, batch_id bigint"


def append(spark: SparkSession, store_path: str, batch_id: int) -> tuple[int, int]:
    """Indexes what a batch's folder holds, overwriting the batch's entries; rows and entailed rows, counted by the same job."""
    rows = stored(spark, store_path, [batch_id]).select("kind", "key", "bucket", "origin", F.col("_metadata.file_path").alias("path"))
    entries = rows.groupBy("kind", "key", "bucket", "path").agg(F.count("*").alias("n_rows"), F.count(F.when(F.col("origin") == "E", 1)).alias("n_entailed"))
    seen = Observation()
    entries = entries.observe(seen, F.sum("n_rows").alias("rows"), F.sum("n_entailed").alias("entailed"))
    entries.coalesce(1).write.mode("overwrite").parquet(f"{store_path}/manifest/batch_id={batch_id}")
    told = seen.get
    return told["rows"] or 0, told["entailed"] or 0


def manifest(spark: SparkSession, store_path: str, batches: list[int]) -> DataFrame:
    if not batches:
        return spark.createDataFrame([], ENTRIES)
    return spark.read.schema(ENTRIES).option("basePath", f"{store_path}/manifest").parquet(*[f"{store_path}/manifest/batch_id={b}" for b in batches])


def entries(rows: DataFrame) -> DataFrame:
    """kind, key, batch_id, n_rows."""
    return rows.groupBy("kind", "key", "batch_id").agg(F.sum("n_rows").alias("n_rows"))


def addresses(rows: DataFrame) -> DataFrame:
    """kind, key, paths in order, n_batches."""
    return rows.groupBy("kind", "key").agg(F.sort_array(F.collect_set("path")).alias("paths"), F.countDistinct("batch_id").alias("n_batches"))
