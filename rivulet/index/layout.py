"""How a batch's triples are stored.

A row carries its index key (object of type triples, else predicate) and lies in triples/batch=/kind=/bucket=, a
bucket being a hash of the key. Rows are rebalanced by bucket, so a frequent key's bucket is written by several tasks, and sorted by
key within each, so row groups are skipped by their bounds. A batch's folder is overwritten whole, so a batch can run again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import key_of, kind_of
from ..vocab import TYPE

BUCKETS = 16
STORED = "s string, p string, o string, o_kind string, origin string, key string, batch bigint, kind string, bucket string"


def write_batch(df: DataFrame, store_path: str, batch_id: int, layout: str = "bucketed", buckets: int = BUCKETS, compact_type_rows: bool = False, codec: str = "snappy") -> None:
    """Writes triples (s, p, o, o_kind, origin). Layouts: bucketed; per_key, one folder per key (small data only); sorted, ranges of keys."""
    keyed = df.select("s", "p", "o", "o_kind", "origin", key_of().alias("key"), kind_of().alias("kind"))
    if compact_type_rows:
        keyed = keyed.withColumn("p", F.when(F.col("kind") == "p", F.col("p"))).withColumn("o", F.when(F.col("kind") == "p", F.col("o")))
    if layout == "per_key":
        placed = keyed.withColumn("bucket", F.concat(F.lit("k-"), F.url_encode("key"))).repartition("kind", "bucket")
    elif layout == "sorted":
        placed = keyed.withColumn("bucket", F.lit("r")).repartitionByRange("kind", "key").sortWithinPartitions("kind", "key")
    else:
        bucket = F.concat(F.lit("b"), F.pmod(F.xxhash64("key"), F.lit(buckets)).cast("string"))
        placed = keyed.withColumn("bucket", bucket).hint("rebalance", F.col("kind"), F.col("bucket")).sortWithinPartitions("kind", "bucket", "key")
    placed.write.mode("overwrite").option("compression", codec).partitionBy("kind", "bucket").parquet(f"{store_path}/triples/batch={batch_id}")


def stored(spark: SparkSession, store_path: str, batches: list[int]) -> DataFrame:
    """Rows of the given batches, with key, kind, bucket and batch."""
    df = spark.read.schema(STORED).option("basePath", f"{store_path}/triples").parquet(*[f"{store_path}/triples/batch={b}" for b in batches]) if batches else spark.createDataFrame([], STORED)
    type_row = F.col("kind") == "o"
    return df.withColumn("p", F.coalesce("p", F.when(type_row, F.lit(TYPE)))).withColumn("o", F.coalesce("o", F.when(type_row, F.col("key"))))
