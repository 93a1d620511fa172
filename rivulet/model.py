"""Row types of the engine, and small local tables."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .vocab import TYPE

#: o_kind: iri, bnode or lit.
TRIPLE = T.StructType([T.StructField(c, T.StringType()) for c in ("s", "p", "o", "o_kind")])
SCHEMA_TRIPLE = T.StructType([T.StructField(c, T.StringType()) for c in ("s", "p", "o")])
INDEX = T.StructType([T.StructField("kind", T.StringType()), T.StructField("key", T.StringType()), T.StructField("batch_id", T.LongType()), T.StructField("path", T.StringType()), T.StructField("n_rows", T.LongType())])
TRIPLE_KEY = ["s", "p", "o", "o_kind"]

_ARROW = {"string": pa.string(), "bigint": pa.int64(), "int": pa.int32(), "boolean": pa.bool_(), "array<string>": pa.list_(pa.string()), "array<bigint>": pa.list_(pa.int64())}


def local(spark: SparkSession, rows: list[tuple], fields: str) -> DataFrame:
    """A table that the plan itself holds (no Python at run time); for rows whose number is bounded."""
    names, kinds = zip(*(f.split() for f in fields.split(", ")))
    columns = [pa.array([r[i] for r in rows], _ARROW[k]) for i, k in enumerate(kinds)]
    return spark.createDataFrame(pa.table(columns, names=list(names)))


def key_of() -> Column:
    """What the index keys a triple by: the object of type triples, else the predicate."""
    return F.when(F.col("p") == TYPE, F.col("o")).otherwise(F.col("p"))


def kind_of() -> Column:
    """o for type triples, else p."""
    return F.when(F.col("p") == TYPE, "o").otherwise("p")


def digest(df: DataFrame) -> DataFrame:
    """p, n, h: rows by predicate, and the sum of the first 32 bits of their MD5."""
    h = F.conv(F.substring(F.md5(F.concat_ws("|", "s", "p", "o")), 1, 8), 16, 10).cast("bigint")
    return df.groupBy("p").agg(F.count("*").alias("n"), F.sum(h).alias("h"))
