"""Bulk saturation: all data so far is saturated anew for each batch."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..mapping.workload import Batch
from ..model import TRIPLE, TRIPLE_KEY, local
from ..places import delete, fresh
from ..rules.apply import apply_subclass, distinct_triples, saturate_staged
from ..rules.stars import Star, saturate_stars
from ..schema.closure import closed
from ..stream.groups import StarSaturator, all_steps, by_kind
from ..vocab import SUBPROPERTY, TYPE


def saturate_once(instances: DataFrame | list[Star], schema: set[tuple[str, str, str]], join: str = "broadcast") -> DataFrame:
    """Closes the schema, then one ordered pass over all instances: triples, or stars, of which less is shuffled."""
    rows = sorted(closed(set(schema)))
    if isinstance(instances, list):
        return saturate_stars(instances, set(rows), staged=True)
    return saturate_staged(instances, local(instances.sparkSession, rows, "s string, p string, o string"), join=join)


class BulkSaturator:
    """start: "raw" saturates all received data, "saturated" the last result with the new batch."""

    def __init__(self, spark: SparkSession, start: str = "raw"):
        self.spark, self.start, self.path = spark, start, fresh(spark, "bulk")
        self.schema: set[tuple[str, str, str]] = set()
        self.result: DataFrame | None = None
        self.times_ms: list[int] = []

    def process_batch(self, batch: Batch) -> DataFrame:
        began, old = time.time(), f"{self.path}/{len(self.times_ms) - 1}"
        self.schema |= set(batch.schema)
        parts = [batch.instances.select(*TRIPLE_KEY)] if batch.instances is not None else []
        if self.start == "raw":
            for own in parts:
                own.write.mode("append").parquet(f"{self.path}/received")
            base = [self.spark.read.schema(TRIPLE).parquet(f"{self.path}/received")]
        else:
            base = [*([self.result] if self.result is not None else []), *parts]
        place = f"{self.path}/{len(self.times_ms)}"
        saturate_once(reduce(DataFrame.unionByName, base), self.schema).write.mode("overwrite").parquet(place)
        self.result = self.spark.read.schema(TRIPLE).parquet(place)
        if self.times_ms:
            delete(self.spark, old)
        self.times_ms.append(round((time.time() - began) * 1000))
        return self.result


class BulkStars:
    """The same over stars. For each batch every stored row is read, every group of alike nodes or edges is saturated from its own beginning, and the whole result is written: with "raw" from a store without a schema,
    whose groups say only what was received, with "saturated" from the last result, to which the batch is added."""

    def __init__(self, spark: SparkSession, start: str = "raw"):
        self.spark, self.start = spark, start
        self.schema: set[tuple[str, str, str]] = set()
        self.base = StarSaturator(spark)
        self.result: StarSaturator | None = None
        self.times_ms: list[int] = []

    def process_batch(self, batch: Batch) -> StarSaturator:
        began, old, n = time.time(), self.result, len(self.times_ms)
        self.schema |= set(batch.schema)
        rows = closed(self.schema)
        up = by_kind(rows)
        if any(TYPE in own for own in up[SUBPROPERTY].values()):
            raise ValueError("properties below rdf:type: saturate their triples")
        self.base.process_batch(batch.stars, [], n)
        if self.start == "raw":
            given = [{f for f, _ in g.history} for g in self.base.groups]
        else:
            given = [set(g.facts) for g in self.base.groups]
            for prev, i in {(prev, i) for p in self.base.pieces for *_, prev, i in p.gids if prev >= 0}:
                given[i] = given[i] | self.base.groups[prev].facts.keys()
        self.result = self.base.rewritten(rows, [all_steps(own, up) for own in given])
        if self.start == "saturated":
            delete(self.spark, self.base.path)
            self.base = self.result
        elif old:
            delete(self.spark, old.path)
        self.times_ms.append(round((time.time() - began) * 1000))
        return self.result


def resaturate(spark: SparkSession, batches: list[Batch], start: str = "raw") -> DataFrame:
    """The result after the last batch; over stars where all batches have them."""
    if all(b.stars or b.given is None for b in batches):
        stars = BulkStars(spark, start)
        for b in batches:
            stars.process_batch(b)
        return stars.result.dataset_at()
    bulk = BulkSaturator(spark, start)
    for b in batches:
        bulk.process_batch(b)
    return bulk.result


def subclass_only(instances: DataFrame, schema: DataFrame) -> DataFrame:
    """Rule 9 alone over a closed schema; every superclass of a class counts."""
    return distinct_triples(apply_subclass(instances, schema))


def subclass_single_valued(instances: DataFrame, schema: DataFrame) -> DataFrame:
    """Rule 9 with one superclass per class, as a plain map from class to superclass keeps it: loses conclusions wherever a class has several."""
    one = schema.filter("p = 'rdfs:subClassOf'").groupBy("s", "p").agg(F.max("o").alias("o"))
    return distinct_triples(apply_subclass(instances, one))
