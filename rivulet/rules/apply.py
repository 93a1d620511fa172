"""The core rules one by one, and in one ordered pass.

A rule joins triples with one kind of schema triples. `join` says how: "broadcast" for schemas whose size has been checked
(those the driver closed), "shuffle" for any size, "auto" leaves it to the optimizer.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TRIPLE_KEY
from ..vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY, TYPE
from .plan import FULL_PLAN, RulePlan


def _pairs(schema: DataFrame, predicate: str, join: str) -> DataFrame:
    own = schema.filter(F.col("p") == predicate).select(F.col("s").alias("low"), F.col("o").alias("high"))
    return F.broadcast(own) if join == "broadcast" else own.hint("shuffle_hash") if join == "shuffle" else own


def _type(subject: str) -> list:
    return [F.col(subject).alias("s"), F.lit(TYPE).alias("p"), F.col("high").alias("o"), F.lit("iri").alias("o_kind")]


def apply_domain(df: DataFrame, schema: DataFrame, join: str = "broadcast") -> DataFrame:
    """Rule 2."""
    return df.join(_pairs(schema, DOMAIN, join), F.col("p") == F.col("low")).select(*_type("s"))


def apply_range(df: DataFrame, schema: DataFrame, literal_subjects: str = "skip", join: str = "broadcast") -> DataFrame:
    """Rule 3; literals get no type unless literal_subjects is "generalized"."""
    typed = df if literal_subjects == "generalized" else df.filter(F.col("o_kind") != "lit")
    return typed.join(_pairs(schema, RANGE, join), F.col("p") == F.col("low")).select(*_type("o"))


def apply_subproperty(df: DataFrame, schema: DataFrame, join: str = "broadcast") -> DataFrame:
    """Rule 7."""
    return df.join(_pairs(schema, SUBPROPERTY, join), F.col("p") == F.col("low")).select("s", F.col("high").alias("p"), "o", "o_kind")


def apply_subclass(df: DataFrame, schema: DataFrame, join: str = "broadcast") -> DataFrame:
    """Rule 9."""
    return df.filter(F.col("p") == TYPE).join(_pairs(schema, SUBCLASS, join), F.col("o") == F.col("low")).select(*_type("s"))


def step_transitive(schema: DataFrame, predicate: str) -> DataFrame:
    """One step of rule 5 or 11: pairs over one pair in between."""
    own = schema.filter(F.col("p") == predicate)
    a, b = own.alias("a"), own.alias("b")
    return a.join(b, F.col("a.o") == F.col("b.s")).select("a.s", F.lit(predicate).alias("p"), "b.o").distinct()


def distinct_triples(df: DataFrame) -> DataFrame:
    return df.select(*TRIPLE_KEY).dropDuplicates(TRIPLE_KEY)


def apply_rule(number: int, df: DataFrame, schema: DataFrame, literal_subjects: str = "skip", join: str = "broadcast") -> DataFrame:
    if number == 3:
        return apply_range(df, schema, literal_subjects, join)
    return {2: apply_domain, 7: apply_subproperty, 9: apply_subclass}[number](df, schema, join)


def conclusions_staged(df: DataFrame, schema: DataFrame, plan: RulePlan = FULL_PLAN, literal_subjects: str = "skip", join: str = "broadcast", per_rule: bool = False) -> DataFrame:
    """What one ordered pass derives from df and a closed schema; may repeat triples of df and of its own."""
    out = None
    for stage in plan.stages:
        base = df if out is None else df.unionByName(out)
        for number in stage:
            made = apply_rule(number, base, schema, literal_subjects, join)
            made = distinct_triples(made) if per_rule else made
            out = made if out is None else out.unionByName(made)
    return df.limit(0) if out is None else out


def saturate_staged(df: DataFrame, closed_schema: DataFrame, plan: RulePlan = FULL_PLAN, literal_subjects: str = "skip", join: str = "broadcast", per_rule: bool = False) -> DataFrame:
    """df and all it entails, as a set: rules 7, then 2 and 3, then 9, each once; per_rule removes repeats after each as well."""
    df = df.select(*TRIPLE_KEY)
    return distinct_triples(df.unionByName(conclusions_staged(df, closed_schema, plan, literal_subjects, join, per_rule)))
