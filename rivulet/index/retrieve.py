"""Loading the stored triples that new schema triples can affect."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import TRIPLE_KEY, local
from ..vocab import SUBCLASS
from .layout import stored
from .manifest import manifest

#: Keys up to which a filter lists them; more are joined. Share of the store beyond which it is scanned without a list of buckets.
LISTED_KEYS, SCAN_SHARE = 500, 0.8


@dataclass
class Found:
    """Folders that hold the keys, the number of (kind, key, batch) entries, of their files and of their rows."""

    places: list[tuple[int, str, str]]
    n_entries: int
    n_files: int
    n_rows: int


def schema_keys(rows: set[tuple[str, str, str]]) -> set[tuple[str, str]]:
    """kind and key of the triples that schema triples read."""
    return {("o" if p == SUBCLASS else "p", s) for s, p, _ in rows}


def matching(spark: SparkSession, keys: set[tuple[str, str]], df: DataFrame) -> DataFrame:
    """Rows of df (kind, key, ...) with one of the keys."""
    if len(keys) <= LISTED_KEYS:
        parts: Column | None = None
        for kind in ("o", "p"):
            own = sorted(k for t, k in keys if t == kind)
            if own:
                part = (F.col("kind") == kind) & F.col("key").isin(*own)
                parts = part if parts is None else parts | part
        return df.filter(parts if parts is not None else F.lit(False))
    return df.join(F.broadcast(local(spark, sorted(keys), "kind string, key string")), ["kind", "key"], "left_semi")


def lookup(spark: SparkSession, store_path: str, batches: list[int], keys: set[tuple[str, str]]) -> Found:
    """Asks the manifest; only folders, of which there are at most batches times kinds times buckets, come to the driver."""
    if not keys or not batches:
        return Found([], 0, 0, 0)
    return folders(matching(spark, keys, manifest(spark, store_path, batches)))


def folders(rows: DataFrame) -> Found:
    """The folders of manifest rows."""
    found = rows.groupBy("batch_id", "kind", "bucket").agg(F.countDistinct("key").alias("n"), F.countDistinct("path").alias("files"), F.sum("n_rows").alias("rows")).collect()
    return Found([(r["batch_id"], r["kind"], r["bucket"]) for r in found], sum(r["n"] for r in found), sum(r["files"] for r in found), sum(r["rows"] for r in found))


def fetch(spark: SparkSession, store_path: str, batches: list[int], keys: set[tuple[str, str]], found: Found | None, store_rows: int = 0) -> DataFrame:
    """Triples with one of the keys: from the found folders, or without them (or where they hold most rows) from a scan of all batches."""
    if found is not None and not found.places:
        return stored(spark, store_path, []).select(*TRIPLE_KEY)
    if found is None or (store_rows and found.n_rows > SCAN_SHARE * store_rows):
        return matching(spark, keys, stored(spark, store_path, batches)).select(*TRIPLE_KEY)
    return matching(spark, keys, from_folders(spark, store_path, found.places)).select(*TRIPLE_KEY)


def from_folders(spark: SparkSession, store_path: str, places: list[tuple[int, str, str]]) -> DataFrame:
    """Stored rows of the named folders only."""
    batches = sorted({b for b, _, _ in places})
    df = stored(spark, store_path, batches)
    # Batches with the same folders share a condition.
    alike: dict[tuple, list[int]] = {}
    for b in batches:
        alike.setdefault(tuple(sorted((k, x) for c, k, x in places if c == b)), []).append(b)
    within = F.lit(False)
    for own, of in alike.items():
        for kind in sorted({k for k, _ in own}):
            within = within | (F.col("batch").isin(*of) & (F.col("kind") == kind) & F.col("bucket").isin(*[x for k, x in own if k == kind]))
    return df.filter(within)
