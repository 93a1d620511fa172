"""Schemas that the given tables make, as large as the tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..vocab import DATATYPE, DOMAIN, RANGE, SCHEMA_PREDICATES, SUBCLASS, SUBPROPERTY


def _name(prefix: str, key: Column | str) -> Column:
    return F.concat(F.lit(prefix), (F.col(key) if isinstance(key, str) else key).cast("string"))


def _made(df: DataFrame, *rows: tuple[Column, str, Column]) -> DataFrame:
    """s, p, o of each row of df; a null key gives none."""
    items = F.array(*[F.struct(s.alias("s"), F.lit(p).alias("p"), o.alias("o")) for s, p, o in rows])
    return df.select(F.explode(items).alias("t")).select("t.*").filter("s is not null and o is not null")


def buyers(spark: SparkSession, sf_dir: str, cycle: bool = False) -> DataFrame:
    """Classes of buyers by customer, nation and region, below each other, and properties of the same kind; with `cycle` the classes alone, and each region's below its nations' too."""
    customers, nations = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("customer", "nation"))
    of, in_, region = _name("c:BuyersOf_", "c_custkey"), "c:BuyersIn_", _name("c:BuyersInRegion_", "n_regionkey")
    low, high = [(of, SUBCLASS, _name(in_, "c_nationkey"))], [(_name(in_, "n_nationkey"), SUBCLASS, region)]
    if cycle:
        high.append((region, SUBCLASS, _name(in_, "n_nationkey")))
    else:
        bought = lambda key: _name("p:boughtIn_", key)
        wide = _name("p:boughtInRegion_", "n_regionkey")
        low.append((_name("p:boughtBy_", "c_custkey"), SUBPROPERTY, bought("c_nationkey")))
        high += [(bought("n_nationkey"), SUBPROPERTY, wide), (bought("n_nationkey"), DOMAIN, _name(in_, "n_nationkey")), (wide, RANGE, region)]
    return _made(customers, *low).unionByName(_made(nations, *high))


def about_vocabulary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The buyers' classes, and of three segments' customers one more schema triple each that is about the vocabulary."""
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet")
    own = lambda segment, *row: _made(customers.filter(F.col("c_mktsegment") == segment), row)
    of = _name("c:BuyersOf_", "c_custkey")
    odd = [
        own("MACHINERY", _name("rdf:_", F.col("c_custkey") + 1), RANGE, of),
        own("BUILDING", _name("p:boughtBy_", "c_custkey"), SUBPROPERTY, F.lit(SUBCLASS)),
        own("HOUSEHOLD", of, SUBCLASS, F.lit(DATATYPE)),
    ]
    return reduce(DataFrame.unionByName, odd, buyers(spark, sf_dir))


#: Which kind of schema triple an event stands for.
ANNOUNCED = dict(zip(("click", "view", "purchase", "signup"), SCHEMA_PREDICATES))


def announced(spark: SparkSession, sf_dir: str, size: int = 4) -> DataFrame:
    """batch, p: kinds of the schema triples that batches of `size` successive events announce, null for an event that announces none."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").filter("event_id is not null")
    kind = reduce(lambda a, x: a.when(F.col("event_type") == x[0], x[1]), ANNOUNCED.items(), F.when(F.lit(False), F.lit("")))
    return events.select(F.floor(F.col("event_id") / size).alias("batch"), kind.alias("p"))
