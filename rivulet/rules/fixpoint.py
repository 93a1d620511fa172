"""Brute force: all rules again and again until nothing is new. The reference that the other ways are tested against."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TRIPLE_KEY
from ..places import delete, fresh
from ..vocab import SCHEMA_PREDICATES, SUBCLASS, SUBPROPERTY
from .apply import apply_rule, distinct_triples, step_transitive

CORE = (2, 3, 5, 7, 9, 11)


def saturate_fixpoint(df: DataFrame, schema: DataFrame, rules: tuple[int, ...] = CORE, literal_subjects: str = "skip", with_schema: bool = False) -> DataFrame:
    """df with everything that the rules derive from it and the schema, which needn't be closed. Rules may apply to schema triples that they derive among df, too."""
    spark = df.sparkSession
    start = df.select(*TRIPLE_KEY).unionByName(schema.select("s", "p", "o", F.lit("iri").alias("o_kind")))
    known, before, path = distinct_triples(start), -1, None
    while True:
        now = fresh(spark, "fixpoint")
        known.write.parquet(now)
        known = spark.read.schema(start.schema).parquet(now)
        if path:
            delete(spark, path)
        path, count = now, known.count()
        if count == before:
            break
        before = count
        own = known.filter(F.col("p").isin(*SCHEMA_PREDICATES)).select("s", "p", "o")
        made = [apply_rule(n, known, own, literal_subjects, "auto") for n in rules if n in (2, 3, 7, 9)]
        made += [step_transitive(own, p).withColumn("o_kind", F.lit("iri")) for n, p in ((5, SUBPROPERTY), (11, SUBCLASS)) if n in rules]
        for m in made:
            known = known.unionByName(m)
        known = distinct_triples(known)
    return known if with_schema else known.filter(~F.col("p").isin(*SCHEMA_PREDICATES))
