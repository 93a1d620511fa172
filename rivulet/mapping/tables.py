"""Triples of the given tables: one scan per table, all of a row's triples from one generated array."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..rules.stars import Star
from ..vocab import TYPE

STAR = ("nation", "customer", "supplier", "part", "orders", "lineitem")
TEXT = ("documents", "labels", "pages", "conversations", "embeddings")


def iri(kind: str, *keys: Column | str) -> Column:
    parts = [F.col(k).cast("string") if isinstance(k, str) else k.cast("string") for k in keys]
    return F.concat(F.lit(f"n:{kind}/"), F.concat_ws("-", *parts))


def cents(x: str) -> Column:
    """A measure as whole hundredths, in text that doesn't depend on how an engine prints doubles."""
    return F.round(F.col(x) * 100).cast("bigint").cast("string")


def _typed(prefix: str, value: Column | str) -> tuple:
    return TYPE, F.concat(F.lit(f"c:{prefix}"), F.col(value) if isinstance(value, str) else value), "iri"


def _parts(table: str) -> tuple[Column, list[tuple]]:
    """Subject and parts of one table; columns of the others aren't made, since each costs a call of the JVM."""
    made = {
        "nation": lambda: (iri("nation", "n_nationkey"), [("p:inRegion", iri("region", "n_regionkey"), "iri")]),
        "customer": lambda: (iri("cust", "c_custkey"), [_typed("Segment_", "c_mktsegment"), ("p:livesIn", iri("nation", "c_nationkey"), "iri"), ("p:balanceCents", cents("c_acctbal"), "lit")]),
        "supplier": lambda: (iri("supp", "s_suppkey"), [("p:basedIn", iri("nation", "s_nationkey"), "iri"), ("p:balanceCents", cents("s_acctbal"), "lit")]),
        "part": lambda: (iri("part", "p_partkey"), [_typed("Brand_", F.substring_index("p_brand", "#", -1)), _typed("PartType_", "p_type"), ("p:priceCents", cents("p_retailprice"), "lit")]),
        "orders": lambda: (iri("ord", "o_orderkey"), [_typed("OrderStatus_", "o_orderstatus"), ("p:placedBy", iri("cust", "o_custkey"), "iri"), ("p:orderCents", cents("o_totalprice"), "lit")]),
        "lineitem": lambda: (iri("li", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), [_typed("Return_", "l_returnflag"), ("p:lineOf", iri("ord", "l_orderkey"), "iri"), ("p:hasPart", iri("part", "l_partkey"), "iri"), ("p:suppliedBy", iri("supp", "l_suppkey"), "iri")]),
        "events": lambda: (iri("ev", "event_id"), [_typed("Event_", "event_type"), ("p:performedBy", iri("cust", "user_id"), "iri"), ("p:eventCents", cents("value"), "lit")]),
        "documents": lambda: (iri("doc", "doc_id"), [_typed("Doc_", "lang"), ("p:fromSource", iri("src", "source"), "iri")]),
        "labels": lambda: (iri("doc", "doc_id"), [(TYPE, F.when(F.col("quality") == 1, "c:QualityDoc"), "iri"), (TYPE, F.when(F.col("toxic") == 1, "c:ToxicDoc"), "iri")]),
        "pages": lambda: (iri("page", "page_id"), [("p:hostedOn", iri("host", F.try_parse_url("url", F.lit("HOST"))), "iri")]),
        "conversations": lambda: (iri("turn", "conv_id", "turn"), [("p:turnOf", iri("conv", "conv_id"), "iri"), ("p:spokenAs", iri("role", "role"), "iri")]),
        "embeddings": lambda: (iri("vec", "vec_id"), [_typed("Cluster_", F.col("label").cast("string"))]),
    }
    return made[table]()


def table_star(df: DataFrame, table: str) -> Star:
    return Star(df, *_parts(table))


def table_triples(df: DataFrame, table: str) -> DataFrame:
    """Triples of one table's rows; parts with a null key or value give none."""
    return table_star(df, table).triples()


def to_triples(spark: SparkSession, sf_dir: str, tables: tuple[str, ...] = (*STAR, "events")) -> DataFrame:
    read = lambda t: table_triples(spark.read.parquet(f"{sf_dir}/{t}.parquet"), t)
    return reduce(DataFrame.unionByName, map(read, tables))


def to_stars(spark: SparkSession, sf_dir: str, tables: tuple[str, ...] = (*STAR, "events")) -> list[Star]:
    """The same triples, those of a row kept together."""
    return [table_star(spark.read.parquet(f"{sf_dir}/{t}.parquet"), t) for t in tables]
