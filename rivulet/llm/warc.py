"""WARC records and files, and a Merkle fixity audit of replicas.

An archive is a table of records: archive (a name), number (its order there), offset and length in bytes, and the record's
SHA-256. The tree of an archive hashes records into leaves and FANOUT consecutive ranges at a time into their parent, with the range's first offset
and length under the hash, up to one root; the roots of all archives are hashed likewise by name into groups. Two replicas
are compared from the top: only children of nodes that differ are looked at, down to the records. A record that one replica lacks, or
that lies elsewhere, is found like a changed one.

Every level is one aggregation of at most FANOUT rows per group, written before the next; no digest reaches the driver.

Defined cases: null content is empty; null urls are written as empty; repeated rows are records of their own, ordered by key, then
content hash; replicas that are alike give no damaged record; an empty table has no tree; other columns are ignored.
"""

from __future__ import annotations

import gzip
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import staged, text_batches

#: Children of a node, records of an archive, the date of records without one.
FANOUT, ARCHIVE_RECORDS, DATE = 16, 1_000, "2024-01-01T00:00:00Z"


def record_text(key: Column, url: Column, content: Column) -> Column:
    """A resource record as text; lengths are those of its UTF-8 bytes."""
    body = F.coalesce(content, F.lit(""))
    return F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: resource\r\nWARC-Record-ID: <urn:record:"), F.coalesce(key.cast("string"), F.lit("")), F.lit(">\r\nWARC-Date: " + DATE + "\r\nWARC-Target-URI: "),
        F.coalesce(url, F.lit("")), F.lit("\r\nContent-Type: text/html\r\nContent-Length: "), F.octet_length(body).cast("string"), F.lit("\r\n\r\n"), body, F.lit("\r\n\r\n"),
    )


def archived(pages: DataFrame, key: str = "page_id", url: str = "url", content: str = "html") -> DataFrame:
    """archive, number, offset, length, key, sha256 of every row: keys in order, ARCHIVE_RECORDS consecutive key values an archive."""
    text = record_text(F.col(key), F.col(url), F.col(content))
    rows = pages.select(F.col(key).alias("key"), F.octet_length(text).cast("long").alias("length"), F.sha2(text.cast("binary"), 256).alias("sha256"))
    rows = rows.withColumn("archive", F.coalesce(F.floor(F.col("key") / ARCHIVE_RECORDS).cast("long"), F.lit(-1).cast("long")))
    # Equal records are counted, and a key's distinct ones numbered by parts of their hashes, so that no key lies in one task, null ones included.
    alike = rows.groupBy("archive", "key", F.substring("sha256", 1, 2).alias("part"), "sha256", "length").agg(F.count("*").alias("n"))
    parts = alike.groupBy("archive", "key", "part").agg(F.sum("n").alias("records"), F.sum(F.col("n") * F.col("length")).alias("bytes"))
    before = Window.partitionBy("archive").orderBy("key", "part").rowsBetween(Window.unboundedPreceding, -1)
    upto = lambda c, window: F.coalesce(F.sum(c).over(window), F.lit(0)).cast("long")
    base = parts.select(F.col("archive").alias("a"), F.col("key").alias("k"), F.col("part").alias("p"), upto("records", before).alias("first"), upto("bytes", before).alias("begin"))
    within = Window.partitionBy("archive", "key", "part").orderBy("sha256").rowsBetween(Window.unboundedPreceding, -1)
    placed = alike.withColumn("lead", upto("n", within)).withColumn("skip", upto(F.col("n") * F.col("length"), within))
    placed = placed.join(base, (F.col("archive") == F.col("a")) & F.col("key").eqNullSafe(F.col("k")) & (F.col("part") == F.col("p")))
    each = placed.select("archive", "key", "sha256", "length", "first", "begin", "lead", "skip", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("i"))
    return each.select("archive", (F.col("first") + F.col("lead") + F.col("i")).alias("number"), (F.col("begin") + F.col("skip") + F.col("i") * F.col("length")).alias("offset"), "length", "key", "sha256")


def _node(level: int, number: Column, offset: Column, length: Column, children: Column) -> Column:
    return F.sha2(F.concat_ws("|", F.lit(str(level)), number.cast("string"), offset.cast("string"), length.cast("string"), children), 256)


def _up(nodes: DataFrame, by: list[str], level: int) -> DataFrame:
    """Parents (by, number, offset, length, digest) of nodes."""
    kids = F.array_sort(F.collect_list(F.struct("number", "digest")))
    up = nodes.groupBy(*by, F.floor(F.col("number") / FANOUT).cast("long").alias("up")).agg(F.min("offset").alias("offset"), F.sum("length").alias("length"), kids.alias("kids"))
    joined = F.array_join(F.transform(F.col("kids"), lambda x: F.concat_ws(":", x["number"].cast("string"), x["digest"])), ",")
    return up.select(*by, F.col("up").alias("number"), "offset", "length", _node(level, F.col("up"), F.col("offset"), F.col("length"), joined).alias("digest"))


class Tree:
    """Levels of a replica, from the records up to one root: inside archives first, then over the archives' tops; base: the lowest archive."""

    def __init__(self, records: DataFrame, base: int):
        leaf = _node(0, F.col("number"), F.col("offset"), F.col("length"), F.concat_ws("|", F.col("key").cast("string"), F.col("sha256")))
        self.base, self.levels = base, [staged(records.select("archive", "number", "offset", "length", "key", "sha256", leaf.alias("digest")))]
        self._climb(self.levels[-1])
        if len(self.levels) == 1:
            self.levels.append(staged(_up(self.levels[0], ["archive"], 1)))
        #: Levels that lie inside archives.
        self.inner = len(self.levels)
        tops = self.levels[-1].select(F.lit(0).cast("long").alias("archive"), (F.col("archive") - base).alias("number"), F.lit(0).cast("long").alias("offset"), "length", "digest")
        self.levels.append(tops)
        self._climb(tops)

    def _climb(self, level: DataFrame) -> None:
        while (level.agg(F.max("number")).first()[0] or 0) > 0:
            level = staged(_up(level, ["archive"], len(self.levels)))
            self.levels.append(level)

    def root(self) -> str | None:
        """The digest of the one node at the top; None without records."""
        top = self.levels[-1].select("digest").first()
        return top and top[0]


def damaged(kept: Tree, replica: Tree) -> DataFrame:
    """archive, number of every record place at which the replicas differ: found from the roots down, through differing nodes' children alone."""
    same = (len(kept.levels), kept.inner) == (len(replica.levels), replica.inner)
    suspects = None
    # Trees of other heights have no nodes to compare above the lower one's archives.
    for k in range(len(kept.levels) - 1 if same else min(kept.inner, replica.inner) - 1, -1, -1):
        sides = [t.levels[k].select("archive", "number", F.col("digest").alias(f"d{i}")) for i, t in enumerate((kept, replica))]
        if suspects is not None and k == kept.inner - 1:  # what the archives' tops stand for
            own = suspects.select((F.col("number") + kept.base).alias("archive"))
            sides = [x.join(own, "archive", "left_semi") for x in sides]
        elif suspects is not None:
            own = suspects.select("archive", F.col("number").alias("up"))
            sides = [x.withColumn("up", F.floor(F.col("number") / FANOUT).cast("long")).join(own, ["archive", "up"], "left_semi").drop("up") for x in sides]
        suspects = staged(sides[0].join(sides[1], ["archive", "number"], "full").filter(~F.col("d0").eqNullSafe(F.col("d1"))).select("archive", "number"))
    return suspects


def audit(kept: DataFrame, replica: DataFrame) -> DataFrame:
    """Every record of kept with intact: whether the replica has the same one at its place; and the replica's records at places that kept lacks, not intact."""
    base = min((x for x in (df.agg(F.min("archive")).first()[0] for df in (kept, replica)) if x is not None), default=0)
    one, two = Tree(kept, base), Tree(replica, base)
    records = one.levels[0].drop("digest")
    if one.root() == two.root():
        return records.withColumn("intact", F.lit(True))
    bad = damaged(one, two).withColumn("bad", F.lit(True))
    surplus = two.levels[0].drop("digest").join(bad, ["archive", "number"]).join(records.select("archive", "number"), ["archive", "number"], "left_anti")
    found = records.join(bad, ["archive", "number"], "left").withColumn("intact", F.col("bad").isNull()).drop("bad")
    return found.unionByName(surplus.withColumn("intact", F.lit(False)).drop("bad"))


# Files


def write_files(pages: DataFrame, path: str, key: str = "page_id", url: str = "url", content: str = "html", compress: bool = True) -> None:
    """Writes the archives as rows of (archive, number, record bytes) in Parquet under path, each record its own gzip member if compressed; export_file puts one together."""
    text = record_text(F.col(key), F.col(url), F.col(content))
    rows = pages.select(F.coalesce(F.floor(F.col(key) / ARCHIVE_RECORDS).cast("long"), F.lit(-1).cast("long")).alias("archive"), F.col(key).alias("key"), text.cast("binary").alias("record"))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in text_batches(batches, "record"):
            records = batch.column(2).to_pylist()
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([gzip.compress(r, mtime=0) if compress else r for r in records], pa.binary())], names=["archive", "key", "record"])

    kind = pages.schema[key].dataType.simpleString()
    rows.mapInArrow(pack, f"archive bigint, key {kind}, record binary").repartition("archive").sortWithinPartitions("archive", "key").write.parquet(path)


def export_file(records: DataFrame, archive: int) -> bytes:
    """The bytes of one archive of write_files' table: ARCHIVE_RECORDS key values, so of bounded size."""
    return b"".join(bytes(r[0]) for r in records.filter(F.col("archive") == archive).orderBy("key").select("record").collect())


_HEAD = re.compile(rb"\r?\n\r?\n")


def parse_records(data: bytes) -> Iterator[tuple[int, int, dict[str, str], bytes]]:
    """Offset, length, headers and content of every record of an uncompressed or a gzip archive; offsets are those of the uncompressed bytes."""
    if data[:2] == b"\x1f\x8b":
        data = gzip.decompress(data)
    at = 0
    while at < len(data):
        head = _HEAD.search(data, at)
        if not data.startswith(b"WARC/", at) or head is None:
            raise ValueError(f"no record at byte {at}")
        lines = data[at : head.start()].decode("utf-8", "replace").splitlines()[1:]
        headers = {k.strip().lower(): v.strip() for k, v in (line.split(":", 1) for line in lines if ":" in line)}
        end = head.end() + int(headers.get("content-length", 0))
        content = data[head.end() : end]
        while data[end : end + 2] == b"\r\n":
            end += 2
        yield at, end - at, headers, content
        at = end


def read_files(spark: SparkSession, path: str) -> DataFrame:
    """path, offset, length, record_id, url, content, sha256 of the records of archive files (.warc, .warc.gz); a file is read whole by one task."""
    import hashlib

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for where, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                plain = gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data
                rows = [(where, at, n, h.get("warc-record-id", ""), h.get("warc-target-uri", ""), body, hashlib.sha256(plain[at : at + n]).hexdigest()) for at, n, h, body in parse_records(plain)]
                kinds = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary(), pa.string()]
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=["path", "offset", "length", "record_id", "url", "content", "sha256"])

    files = spark.read.format("binaryFile").load(path).select("path", "content")
    return files.mapInArrow(run, "path string, offset bigint, length bigint, record_id string, url string, content binary, sha256 string")
