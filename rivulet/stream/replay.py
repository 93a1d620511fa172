"""Running a list of batches one after another."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..mapping.workload import Batch
from ..metrics import BatchReport
from ..model import local
from .engine import IncrementalSaturator
from .groups import StarSaturator


def batch_triples(saturator: IncrementalSaturator, batch: Batch) -> DataFrame | None:
    """A batch's schema and instance triples in one table, as a stream would bring them."""
    schema = local(saturator.spark, [(*r, "iri") for r in batch.schema], "s string, p string, o string, o_kind string") if batch.schema else None
    if batch.instances is None or schema is None:
        return batch.instances if schema is None else schema
    return batch.instances.unionByName(schema)


def run_stars(saturator: StarSaturator, batches: list[Batch]) -> list[BatchReport]:
    return [saturator.process_batch(b.stars, b.schema, b.batch_id) for b in batches]


def run(saturator: IncrementalSaturator, batches: list[Batch]) -> list[BatchReport]:
    return [saturator.process_batch(batch_triples(saturator, b), b.batch_id) for b in batches]
