"""The rules outside the core: single passes over instance or schema triples."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..vocab import CLASS, CONTAINER_MEMBERSHIP, DATATYPE, DOMAIN, LITERAL, MEMBER, PROPERTY, RANGE, RESOURCE, SUBCLASS, SUBPROPERTY, TYPE
from .apply import distinct_triples
from .fixpoint import CORE, saturate_fixpoint


def _rows(df: DataFrame, s, p: str, o) -> DataFrame:
    return df.select(s.alias("s"), F.lit(p).alias("p"), o.alias("o"), F.lit("iri").alias("o_kind"))


def _of_type(df: DataFrame, cls: str) -> DataFrame:
    return df.filter((F.col("p") == TYPE) & (F.col("o") == cls))


def declarations(schema: DataFrame) -> DataFrame:
    """Class and property declarations of the terms that a schema relates."""
    sub, top = F.col("p") == SUBCLASS, F.col("p") == SUBPROPERTY
    classes = schema.filter(sub).select(F.col("s").alias("t")).union(schema.filter(~top).select("o"))
    properties = schema.filter(~sub).select(F.col("s").alias("t")).union(schema.filter(top).select("o"))
    return distinct_triples(_rows(classes, F.col("t"), TYPE, F.lit(CLASS)).unionByName(_rows(properties, F.col("t"), TYPE, F.lit(PROPERTY))))


def apply_rule(n: int, df: DataFrame) -> DataFrame:
    """Conclusions of rule n (1, 4, 6, 8, 10, 12, 13) on triples."""
    s, o = F.col("s"), F.col("o")
    if n == 1:
        lit = df.filter(F.col("o_kind") == "lit")
        out = _rows(lit, F.concat(F.lit("_:lit_"), F.sha2(o, 256)), TYPE, F.lit(LITERAL))
    elif n == 4:
        out = _rows(df, s, TYPE, F.lit(RESOURCE)).unionByName(_rows(df.filter(F.col("o_kind") != "lit"), o, TYPE, F.lit(RESOURCE)))
    elif n == 6:
        out = _rows(_of_type(df, PROPERTY), s, SUBPROPERTY, s)
    elif n == 8:
        out = _rows(_of_type(df, CLASS), s, SUBCLASS, F.lit(RESOURCE))
    elif n == 10:
        out = _rows(_of_type(df, CLASS), s, SUBCLASS, s)
    elif n == 12:
        out = _rows(_of_type(df, CONTAINER_MEMBERSHIP), s, SUBPROPERTY, F.lit(MEMBER))
    elif n == 13:
        out = _rows(_of_type(df, DATATYPE), s, SUBCLASS, F.lit(LITERAL))
    else:
        raise ValueError(f"rule {n} isn't one of the extended rules")
    return distinct_triples(out)


def saturate_full(df: DataFrame, schema: DataFrame) -> DataFrame:
    """Saturation under all thirteen rules: schema-making rules and the core in turn until nothing is new."""
    known, before = df, -1
    while True:
        known = saturate_fixpoint(known, schema, CORE, with_schema=True)
        count = known.count()
        if count == before:
            return known
        before = count
        for n in (1, 4, 6, 8, 10, 12, 13):
            known = known.unionByName(apply_rule(n, known))
        known = distinct_triples(known)
