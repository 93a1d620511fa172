"""Triples in Parquet, CSV, JSON, ORC and N-Triples."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..model import TRIPLE
from . import ntriples


def read_triples(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    if fmt == "ntriples":
        return ntriples.read(spark, path, "DROPMALFORMED").select("s", "p", "o", "o_kind")
    return spark.read.schema(TRIPLE).format(fmt).load(path)


def write_triples(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    if fmt == "ntriples":
        ntriples.write(df, path, mode)
    else:
        df.select("s", "p", "o", "o_kind").write.mode(mode).format(fmt).save(path)
