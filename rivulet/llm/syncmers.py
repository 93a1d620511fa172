"""Closed syncmers as context-free anchors, fingerprints of them, and the comparison of each text with its successor.

A k-mer of code points is an anchor if the smallest hash among its inner s-mers is that of its first or its last one. Whether it is one
depends on the k-mer alone, so the anchors of a text put together from two others are those of the parts, and
those that span the seam. A fingerprint keeps the smallest anchor hash in each of BINS classes of hashes, in four hexadecimal
digits (0000: none); likeness is the share of equal bins among those that either text fills, an estimate of the
Jaccard similarity of the anchor sets. A text without an anchor (shorter than a k-mer, or none happens to be one) has its
own hash for one.

Successors: texts are dealt by ranges of doc_id, the first row of each range goes to the range before it as well, and each
task walks its ranges in order with two texts in memory. The text is shuffled once.

Defined cases: null text is empty; two texts without words or code points are alike (1.0); rows without an id come first; equal ids are ordered by
a hash of their texts, then arbitrarily among equal texts; a single row is its own successor; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_batches

K, S, BINS = 12, 5, 64
RANGE_ROWS, MOST_RANGES = 2_000, 20_000
_A, _B, _C, _M = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93))


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")


def anchors(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions and 64-bit hashes of the closed syncmers."""
    n = len(codes) - K + 1
    if n < 1:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    wide = codes.astype(np.uint64)
    m = len(codes) - S + 1
    h = wide[:m].copy()
    for j in range(1, S):
        h *= _A
        h += wide[j : j + m]
    h ^= h >> np.uint64(29)
    h *= _M
    h ^= h >> np.uint64(32)
    inner = K - S + 1
    low, size = h, 1
    while 2 * size <= inner:
        low = np.minimum(low[:-size], low[size:])
        size *= 2
    if size < inner:
        low = np.minimum(low[: n], low[inner - size : inner - size + n])
    at = np.flatnonzero((h[:n] == low[:n]) | (h[inner - 1 : inner - 1 + n] == low[:n]))
    found = (h[at] * _A) ^ (h[at + S] * _B) ^ (h[at + K - S] * _C)
    found ^= found >> np.uint64(31)
    return at, found * _M


def sketch(hashes: np.ndarray, text: str) -> np.ndarray:
    """The bins of a fingerprint; text: of an anchorless text."""
    if not len(hashes):
        if not text:
            return np.zeros(BINS, np.uint16)
        hashes = np.array([xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass"))], np.uint64)
    top = np.full(BINS, np.iinfo(np.uint64).max)
    np.minimum.at(top, (hashes >> np.uint64(58)).astype(np.int64), hashes << np.uint64(6))
    filled = np.zeros(BINS, bool)
    filled[(hashes >> np.uint64(58)).astype(np.int64)] = True
    return np.where(filled, (top >> np.uint64(6)) % np.uint64(65535) + np.uint64(1), 0).astype(np.uint16)


def likeness(one: np.ndarray, two: np.ndarray) -> float:
    either = (one > 0) | (two > 0)
    return float((one == two)[either].mean()) if either.any() else 1.0


def written(bins: np.ndarray) -> str:
    return bins.astype(">u2").tobytes().hex()


def text_anchors(docs: DataFrame) -> DataFrame:
    """doc_id, positions array<bigint>, hashes array<bigint> of every row: the anchors for positional matching."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in text_batches(batches):
            found = [anchors(code_points(t or "")) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x for x, _ in found], pa.list_(pa.int64())), pa.array([h.view(np.int64) for _, h in found], pa.list_(pa.int64()))], names=["doc_id", "positions", "hashes"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, positions array<bigint>, hashes array<bigint>")


def matches(one: DataFrame, two: DataFrame) -> DataFrame:
    """hash, doc_id and position in either table (text_anchors) of equal anchors that occur once in each of their texts."""

    def once(df: DataFrame, tag: str) -> DataFrame:
        flat = df.select("doc_id", F.explode(F.arrays_zip("positions", "hashes")).alias("x"))
        return flat.groupBy(F.col("x.hashes").alias("hash"), F.col("doc_id").alias(f"doc_{tag}")).agg(F.min("x.positions").alias(f"position_{tag}"), F.count("*").alias("n")).filter("n = 1").drop("n")

    return once(one, "a").join(once(two, "b"), "hash")


class _Text:
    def __init__(self, doc_id: int | None, text: str):
        self.doc_id, self.text, self.codes = doc_id, text, code_points(text)
        self.at, self.hashes = anchors(self.codes)
        self.bins = sketch(self.hashes, text)


def edited_bins(own: _Text, after: _Text) -> tuple[str, np.ndarray]:
    """own's text with its last half replaced by after's beginning, and the bins of that."""
    taken = len(own.text) // 2
    kept, put = len(own.text) - taken, min(taken, len(after.text))
    text = own.text[:kept] + after.text[:put]
    seam = np.concatenate([own.codes[max(0, kept - K + 1) : kept], after.codes[: min(put, K - 1)]])
    parts = [own.hashes[: np.searchsorted(own.at, kept - K, "right")], after.hashes[: np.searchsorted(after.at, put - K, "right")], anchors(seam)[1]]
    return text, sketch(np.concatenate(parts), text)


COLUMNS = "doc_id bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (range, lead, doc_id, text) in order; a range's rows are followed by one or more lead rows."""
    before: _Text | None = None
    inside = None
    for batch in text_batches(batches):
        out: list[tuple] = []
        for number, lead, doc_id, text in zip(*(batch.column(i).to_pylist() for i in range(4))):
            if number != inside:
                before, inside = None, number
            if lead and before is None:
                continue
            now = _Text(doc_id, text or "")
            if before is not None:
                edited, bins = edited_bins(before, now)
                out.append((before.doc_id, len(before.text), hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(), written(before.bins), written(bins), likeness(before.bins, bins), likeness(before.bins, now.bins)))
            before = None if lead else now
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], k) for i, k in enumerate(kinds)], names=[c.split()[0] for c in COLUMNS.split(", ")])


def compared(docs: DataFrame) -> DataFrame:
    """Fingerprints of every row's text and of its edited text, and how alike they, and it and its successor's, are."""
    lowest = F.lit(-(1 << 63)).cast("long")
    ids = docs.select(F.coalesce(F.col("doc_id").cast("long"), lowest).alias("id"))
    rows = ids.count()
    ranges = min(MOST_RANGES, max(1, rows // RANGE_ROWS))
    # At most MOST_RANGES numbers, whatever the table's size.
    cuts = ids.agg(F.percentile_approx("id", F.array(*[F.lit(i / ranges) for i in range(1, ranges)]), 10 * ranges)).first()[0] if ranges > 1 else []
    edges = np.unique(np.array(cuts, np.int64))

    @F.pandas_udf("int")
    def range_of(x: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(edges, x.to_numpy(np.int64), "right").astype(np.int32))

    first = {r["number"]: r["least"] for r in ids.groupBy(range_of("id").alias("number")).agg(F.min("id").alias("least")).collect()}
    order = sorted(first)
    # The first id of every range leads its predecessor; that of the first range leads the last.
    leads = {first[n]: order[i - 1] for i, n in enumerate(order)}

    @F.pandas_udf("array<int>")
    def ranges_of(x: pd.Series) -> pd.Series:
        own = np.searchsorted(edges, x.to_numpy(np.int64), "right")
        return pd.Series([[n, -1 - leads[v]] if v in leads else [n] for v, n in zip(x.tolist(), own.tolist())])

    keyed = docs.select(F.coalesce(F.col("doc_id").cast("long"), lowest).alias("id"), F.col("doc_id").cast("long").alias("doc_id"), "text")
    placed = keyed.withColumn("to", ranges_of("id")).select("id", "doc_id", "text", F.explode("to").alias("to"))
    placed = placed.select(F.when(F.col("to") < 0, -1 - F.col("to")).otherwise(F.col("to")).alias("number"), (F.col("to") < 0).cast("int").alias("lead"), "doc_id", "text", "id")
    walked = placed.repartition("number").sortWithinPartitions("number", "lead", "id", F.xxhash64("text")).select("number", "lead", "doc_id", "text")
    return walked.mapInArrow(_compare, COLUMNS)
