"""SimHash fingerprints, and links between them through pivot distance tables.

Fingerprints: texts are lower-cased in A-Z, cut at ASCII white space and read as word shingles; bit b of the 64 is 1 if
it is set in more than half of the shingles' XXH64 values (seed 42, unsigned; repeats count).

Links: only distinct fingerprints are compared. Each carries its table of Hamming distances to reference fingerprints:
the zero pattern and the 64 single-bit patterns in four sections, and REFERENCES spread ones. Two fingerprints that
differ in at most two bits have equal distances, relative to the zero pattern, to all references of two sections at
least, so pairs meet under one of six pairs of sections and none is lost. Of those that meet, the ones whose distances to
any spread reference differ by more than the radius are discarded, the others verified bit by bit. Where more
than CROWD fingerprints meet under one key, they are linked through their shared one-bit neighbours instead: each goes
to itself and to all its neighbours in the 32 bits that the key leaves open, and whoever meets there is within two bits. This is as
exact, and in proportion to the crowd, not to its square.

Defined cases: null, empty or blank text has fingerprint zero and is linked like any other; a text of fewer words than a
shingle is one shingle; null ids keep their row and never name a component that has an id; repeated rows stay; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import staged, text_batches
from .graph import components

SHINGLE_WORDS, RADIUS, REFERENCES, CROWD = 3, 2, 12, 256
_SECTIONS = range(4)


def shingle_hashes(text: str | None, n: int = SHINGLE_WORDS) -> np.ndarray:
    """XXH64 of every shingle, in order."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if len(words) > n:
        grams = map(b" ".join, zip(*(words[i:] for i in range(n))))
    else:
        grams = [b" ".join(words)] if words else []
    hashed = xxhash.xxh64_intdigest
    return np.array([hashed(g, 42) for g in grams], np.uint64)


def fingerprint(hashes: np.ndarray) -> int:
    """The fingerprint as a signed 64-bit number."""
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, n: int = SHINGLE_WORDS) -> DataFrame:
    """doc_id, fp bigint of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in text_batches(batches):
            found = [fingerprint(shingle_hashes(text, n)) for text in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.int64())], names=["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, fp bigint")


def references(n: int = REFERENCES) -> list[int]:
    """n spread reference fingerprints: XXH64 of 0, 1, ..., as signed numbers."""
    return [int(np.uint64(xxhash.xxh64_intdigest(str(i).encode(), 0)).astype(np.int64)) for i in range(n)]


def _distance(a: Column, b: Column) -> Column:
    return F.bit_count(a.bitwiseXOR(b))


def _section_key(fp: Column, pair: tuple[int, int]) -> Column:
    """The distances to the single-bit references of two sections relative to that to the zero pattern: -1 where the bit is set, 1 elsewhere; written as those bits."""
    part = [F.shiftrightunsigned(fp, 16 * s).bitwiseAND(F.lit(0xFFFF)) for s in pair]
    return F.shiftleft(part[0], 16).bitwiseOR(part[1])


def _open_bits(pair: tuple[int, int]) -> list[int]:
    return [1 << b if b < 63 else -(1 << 63) for b in range(64) if b // 16 not in pair]


def links(fps: DataFrame) -> DataFrame:
    """Pairs a, b of distinct fingerprints that join all fingerprints within RADIUS bits of each other (fps: column fp, distinct; best staged)."""
    pairs = list(combinations(_SECTIONS, 2))
    keyed = fps.select("fp", F.posexplode(F.array(*[_section_key(F.col("fp"), p) for p in pairs])).alias("pair", "key"))
    met = keyed.groupBy("pair", "key").agg(F.count("*").alias("n")).filter("n > 1")
    keyed = staged(keyed.join(met, ["pair", "key"]))

    tables = [_distance(F.col("fp"), F.lit(r)).cast("byte").alias(f"p{i}") for i, r in enumerate(references())]
    few = keyed.filter(F.col("n") <= CROWD).select("pair", "key", "fp", *tables)
    x, y = few.alias("x"), few.alias("y")
    within = F.lit(True)
    for i in range(REFERENCES):
        within = within & (F.abs(F.col(f"x.p{i}") - F.col(f"y.p{i}")) <= RADIUS)
    near = x.join(y, (F.col("x.pair") == F.col("y.pair")) & (F.col("x.key") == F.col("y.key")) & (F.col("x.fp") < F.col("y.fp")) & within & (_distance(F.col("x.fp"), F.col("y.fp")) <= RADIUS))
    near = near.select(F.col("x.fp").alias("a"), F.col("y.fp").alias("b"))

    crowd = keyed.filter(F.col("n") > CROWD)
    steps = F.element_at(F.array(*[F.array(*[F.lit(b).cast("long") for b in [0, *_open_bits(p)]]) for p in pairs]), F.col("pair") + 1)
    spread = crowd.select("pair", "key", "fp", F.explode(steps).alias("step")).select("fp", F.col("fp").bitwiseXOR(F.col("step")).alias("at"))
    hubs = spread.groupBy("at").agg(F.min("fp").alias("hub"))
    through = spread.join(hubs, "at").filter("fp <> hub").select(F.col("fp").alias("a"), F.col("hub").alias("b"))
    return near.unionByName(through).distinct()


def linked_components(prints: DataFrame) -> DataFrame:
    """doc_id, fp, component_id (the smallest doc_id reachable) of every row of prints (doc_id, fp), which should be staged."""
    distinct = staged(prints.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count("*").alias("n")))
    label = components(links(distinct.select("fp"))).withColumnRenamed("node", "fp")
    labelled = distinct.join(label, "fp", "left").withColumn("label", F.coalesce("label", "fp"))
    least = labelled.groupBy("label").agg(F.min("first").alias("component_id"), F.sum("n").alias("members"))
    named = labelled.select("fp", "label").join(least.filter("members > 1"), "label").select("fp", "component_id", F.lit(True).alias("shared"))
    return prints.join(named, "fp", "left").select("doc_id", "fp", F.when(F.col("shared"), F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hexadecimal digits), component_id of every row."""
    found = linked_components(staged(fingerprints(docs)))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
