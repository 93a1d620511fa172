"""Experiment workloads: an initial chunk and micro-batches that bring slices of the events and of the schema."""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..rules.stars import Star
from .ontology import ONTOLOGY
from .tables import STAR, table_star, to_stars, to_triples

Rows = list[tuple[str, str, str]]


@dataclass
class Batch:
    """Instance triples (None: none; given as a table or by a call) and schema triples that arrive together; stars: the same instance triples, those of a row kept together."""

    batch_id: int
    given: DataFrame | Callable[[], DataFrame] | None
    schema: Rows = field(default_factory=list)
    stars: list[Star] = field(default_factory=list)

    @cached_property
    def instances(self) -> DataFrame | None:
        """Its plan is made only where it is asked for: runs over stars don't."""
        return self.given() if callable(self.given) else self.given


def schema_order(rows: Rows) -> Rows:
    return sorted(rows, key=lambda r: hashlib.md5("|".join(r).encode()).hexdigest())


def schema_slices(rows: Rows, prior: int, n: int) -> list[Rows]:
    """Slice 0: the first `prior` in hash order; the others tile the rest."""
    ordered = schema_order(rows)
    rest = ordered[prior:]
    out = [ordered[:prior]] + [[] for _ in range(n)]
    for r, row in enumerate(rest):
        out[1 + r * n // len(rest)].append(row)
    return out


def prior_count(percent: int, rows: Rows = ONTOLOGY) -> int:
    return percent * len(rows) // 100


#: Percentage of prior schema triples and number of batches of the three experiments, and of one whose schema is all known first.
WORKLOADS = {"w1": (25, 15), "w2": (9, 10), "w3": (10, 9), "w10": (100, 15)}


def _between(events: DataFrame, low: int | None, high: int | None) -> DataFrame:
    """Events with ids from low up to before high; the first and the last slice are open, so that ids outside the row count aren't lost, and the first takes null ids."""
    own = F.lit(True) if low is None else F.col("event_id") >= low
    if high is not None:
        own = own & (F.col("event_id") < high)
    return events.filter(own | F.col("event_id").isNull() if low is None else own)


def partition(spark: SparkSession, sf_dir: str, percent: int, n: int, order: list[int] | None = None) -> list[Batch]:
    """Batch 0 is the initial chunk: all but the events, and the prior schema; batch i brings the i-th of n equal event slices."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    total, every = events.count(), table_star(events, "events")
    slices = schema_slices(ONTOLOGY, prior_count(percent), n)
    out = [Batch(0, lambda: to_triples(spark, sf_dir, STAR), slices[0], to_stars(spark, sf_dir, STAR))]
    for i in range(n):
        # Slice i holds the events whose id * n / total rounds down to i: a range, which the scan skips by.
        low, high = -(-i * total // n), -(-(i + 1) * total // n)
        own = _between(events, low if i else None, high if i + 1 < n else None)
        star = replace(every, df=own)
        out.append(Batch(i + 1, star.triples, slices[1 + (order[i] if order else i)], [star]))
    return out


def by_size(spark: SparkSession, sf_dir: str, i: int, percent: int = 25, units: int = 28) -> list[Batch]:
    """Batches of i units, a unit being one 28th of the events; the schema that isn't prior is spread evenly."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    total, every = events.count(), table_star(events, "events")
    n = -(-units // i)
    slices = schema_slices(ONTOLOGY, prior_count(percent), n)
    out = [Batch(0, lambda: to_triples(spark, sf_dir, STAR), slices[0], to_stars(spark, sf_dir, STAR))]
    for k in range(n):
        low = -(-k * i * total // units)
        high = -(-(k + 1) * i * total // units)
        star = replace(every, df=_between(events, low if k else None, high if k + 1 < n else None))
        out.append(Batch(k + 1, star.triples, slices[k + 1], [star]))
    return out


def schema_last(spark: SparkSession, sf_dir: str) -> list[Batch]:
    """All instances first, then the whole schema without any."""
    return [Batch(0, lambda: to_triples(spark, sf_dir), [], to_stars(spark, sf_dir)), Batch(1, None, list(ONTOLOGY))]
