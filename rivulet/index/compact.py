"""Merging many batches' files into few."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..model import TRIPLE_KEY
from .layout import stored, write_batch


def compact(saturator, upto_batch: int):
    """A new store, at a fresh place, whose first batch holds all triples up to a batch once, and its saturator."""
    batches = [b for b in saturator.committed if b <= upto_batch]
    rows = stored(saturator.spark, saturator.path, batches).groupBy(*TRIPLE_KEY).agg(F.max("origin").alias("origin"))
    merged = saturator.sibling()
    if saturator.registry.wide:
        merged.registry.absorb_table(saturator.registry.table(upto_batch + 1), upto_batch)
    else:
        merged.registry.put(upto_batch, saturator.registry.rows(upto_batch + 1))
    merged.hold(saturator.quarantine(upto_batch + 1).drop("batch"), upto_batch)
    merged.store_rows(rows, upto_batch)
    return merged
