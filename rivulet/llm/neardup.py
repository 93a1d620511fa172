"""Near-duplicate removal: SimHash links through pivot tables, and a banded search for what their radius can't reach.

Texts are read as shingles of five words. Texts of equal or near SimHash fingerprints are linked as in `simhash`. Two texts with
a Jaccard similarity of 0.8 differ in about ten of 64 fingerprint bits, far beyond a radius that pivots can search without
loss, so texts that share all six minima of one of BANDS bands meet too, and are linked if their sets of shingles reach the similarity.
Texts with equal sets are one node.

The search has two passes. In the first, bands' buckets of at most FULL_BUCKET nodes give all pairs, larger ones each node with the
bucket's hub (one order of all nodes chooses hubs, so buckets of one family mostly have the same); most copies are joined by that. In the second, the larger buckets give all remaining pairs: those of nodes that the first
pass didn't join, met in blocks of about BLOCK nodes (fewer long ones), less those whose share of equal bytes among SKETCH min-hashes, corrected for chance, is below LEAST (four standard errors under the
similarity). A block compares its pairs where they meet and gives only links that join more than its others do. Pairs within a group need no comparison, as only groups are asked for, so a large
bucket costs comparisons in proportion to its square only where its texts are unlike. Groups are connected components.

All pairs are decided by their sets of shingles, which are made again from the texts of those documents alone, in the first pass for
blocks of about SETS of them that are close to each other. A Bloom filter of fixed size keeps most other texts out of the shuffle that fetches them.

Defined cases: null or empty texts are alike; rows of one doc_id are one document, which stays or goes whole; rows without an
id stay; of a group the lowest doc_id stays; an empty table gives no rows; all columns pass.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import simhash, urlfilter
from .common import drop_staged, release, staged, text_batches
from .graph import components

WORDS, SIMILARITY, LEAST = 5, 0.8, 0.7
SKETCH, BANDS, BAND_ROWS, FULL_BUCKET = 256, 32, 6, 12
#: Nodes of a block whose sketches, or whose sets, are compared at once; a set of so many shingles counts as one node more.
BLOCK, SETS, LONG_SET = 1024, 256, 2_000
#: Rows up to which a table of numbers is broadcast.
FEW = 200_000


def _multipliers() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(11)
    return rng.integers(0, 1 << 31, SKETCH, np.uint32) * np.uint32(2) + np.uint32(1), rng.integers(0, 1 << 32, SKETCH, np.uint32)


def minima(hashes: np.ndarray, n: int = SKETCH) -> np.ndarray:
    """The first n min-hashes of a set of 64-bit hashes; all ones for the empty set."""
    a, b = (x[:n] for x in _multipliers())
    low = np.full(n, 0xFFFFFFFF, np.uint32)
    short = (hashes ^ (hashes >> np.uint64(32))).astype(np.uint32)
    for at in range(0, len(short), 1024):
        mixed = short[at : at + 1024, None] * a + b
        mixed ^= mixed >> np.uint32(15)
        low = np.minimum(low, (mixed * np.uint32(0x2C1B3C6D)).min(0))
    return low


def _node(shingles: np.ndarray) -> int:
    """The number of a sorted set of shingle hashes."""
    return int(np.uint64(xxhash.xxh64_intdigest(shingles.astype("<u8").tobytes(), 42)).astype(np.int64))


def _sketch(shingles: np.ndarray) -> bytes:
    """A byte of each minimum."""
    return minima(shingles).astype(np.uint8).tobytes()


def banded(docs: DataFrame) -> DataFrame:
    """doc_id, node (number of the set of shingles), size (of the set), fp (SimHash), bands (hashes of the bands) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mix = np.random.default_rng(5).integers(1, 1 << 62, BAND_ROWS, np.uint64) | np.uint64(1)
        for batch in text_batches(batches):
            numbers, sizes, prints, bands = [], [], [], []
            for text in batch.column(1).to_pylist():
                hashes = simhash.shingle_hashes(text, WORDS)
                shingles = np.unique(hashes)
                low = minima(shingles, BANDS * BAND_ROWS)
                numbers.append(_node(shingles))
                sizes.append(len(shingles))
                prints.append(simhash.fingerprint(hashes))
                bands.append((low.reshape(BANDS, BAND_ROWS).astype(np.uint64) * mix).sum(1, dtype=np.uint64).view(np.int64))
            columns = [batch.column(0), pa.array(numbers, pa.int64()), pa.array(sizes, pa.int64()), pa.array(prints, pa.int64()), pa.array(bands, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "node", "size", "fp", "bands"])
        release()

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, node bigint, size bigint, fp bigint, bands array<bigint>")


def _texts(docs: DataFrame, nodes: DataFrame, asked: DataFrame) -> DataFrame:
    """asked (node, ...) with the text of the nodes; a row whose text belongs to another node of the same id may be among them.

    Up to FEW rows, some 30 bytes each, asked is broadcast; beyond that texts that a Bloom filter passes are shuffled by id.
    """
    wanted = staged(asked.join(nodes.select("node", F.col("first").alias("__id")), "node"))
    texts, n = docs.select(F.col("doc_id").alias("__id"), "text"), wanted.count()
    if n <= FEW:
        return texts.join(F.broadcast(wanted), "__id").drop("__id")
    return _flagged(texts, "__id", wanted.select("__id").distinct()).filter("__likely").drop("__likely").join(wanted, "__id").drop("__id")


def _flagged(rows: DataFrame, key: str, wanted: DataFrame) -> DataFrame:
    """rows with __likely: whether a Bloom filter of wanted (column key, distinct) passes the key; true for all of those and few others."""
    filtered, blocks = urlfilter.bloom(wanted.select(F.col(key).cast("string").alias("form")), wanted.count())
    return urlfilter.flagged(rows, F.col(key).cast("string"), filtered, blocks, "__likely")


def _shares(one: np.ndarray, two: np.ndarray) -> np.ndarray:
    """Estimated similarities of sketches, row by row."""
    return ((one == two).mean(1) - 1 / 256) / (1 - 1 / 256)


def _pairs(nodes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Pairs a, b of nodes for the first pass, and the rows (key, node) of the buckets too large for all pairs."""
    # One exchange by key serves the counts and the join.
    keyed = nodes.select("node", F.posexplode("bands").alias("band", "own")).select(F.xxhash64("band", "own").alias("key"), "node").repartition("key")
    size = keyed.groupBy("key").agg(F.count("*").alias("n"), F.min_by("node", F.xxhash64("node", F.lit(3))).alias("hub")).filter("n > 1")
    met = staged(keyed.join(size, "key"))
    few, many = met.filter(F.col("n") <= FULL_BUCKET), met.filter(F.col("n") > FULL_BUCKET)
    x, y = few.alias("x"), few.alias("y")
    all_pairs = x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.node") < F.col("y.node"))).select(F.col("x.node").alias("a"), F.col("y.node").alias("b"))
    star = many.filter("node <> hub").select(F.least("node", "hub").alias("a"), F.greatest("node", "hub").alias("b"))
    return staged(all_pairs.unionByName(star).distinct()), many.select("key", "node")


def _across(many: DataFrame, label: DataFrame, nodes: DataFrame, docs: DataFrame) -> DataFrame:
    """Links a, b between nodes of one key in many (key, node) that have different labels, as many as join all that are alike.

    The nodes of a key's commonest label form blocks of their own, which only meet the blocks of the other nodes.
    """
    own = staged(many.join(label, "node", "left").select("key", "node", F.coalesce("label", "node").alias("label")).join(nodes.select("node", (1 + F.col("size") / LONG_SET).alias("weight")), "node"))
    shares = own.groupBy("key", "label").agg(F.sum("weight").alias("n"))
    parts = shares.groupBy("key").agg(F.sum("n").alias("all"), F.max("n").alias("most"), F.count("*").alias("labels"), F.max_by("label", F.struct("n", "label")).alias("common")).filter("labels > 1")
    blocks = lambda n: F.ceil(n / BLOCK).cast("int")
    parts = parts.select("key", "common", F.greatest(blocks(F.col("all") - F.col("most")), F.lit(1)).alias("others"), blocks(F.col("most")).alias("commons"))
    salt, is_common = F.xxhash64("node", F.lit(7)), F.col("label") == F.col("common")
    placed = own.join(parts, "key").withColumn("block", F.when(is_common, F.col("others") + F.pmod(salt, "commons")).otherwise(F.pmod(salt, "others")).cast("int"))
    last = F.when(is_common, F.col("others")).otherwise(F.col("others") + F.col("commons")) - 1
    spread = placed.select("key", "node", "label", "block", F.explode(F.sequence(F.lit(0), last)).alias("meets"))
    spread = staged(spread.select("key", F.least("block", "meets").alias("low"), F.greatest("block", "meets").alias("high"), "block", "node", "label"))

    def sketched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in text_batches(batches):
            shingles = [np.unique(simhash.shingle_hashes(t, WORDS)) for t in batch.column(1).to_pylist()]
            fits = pa.array([_node(x) == n for x, n in zip(shingles, batch.column(0).to_pylist())], pa.bool_())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([_sketch(x) for x in shingles], pa.binary())], names=["node", "text", "sketch"]).filter(fits)

    def run(table: pa.Table) -> pa.Table:
        table = table.take(np.unique(table["node"].to_numpy(), return_index=True)[1])
        low, block, node, label = (table[c].to_numpy() for c in ("low", "block", "node", "label"))
        marks, within = np.frombuffer(b"".join(table["sketch"].to_pylist()), np.uint8).reshape(-1, SKETCH), table["high"][0].as_py() == low[0]
        left = np.arange(len(node)) if within else np.flatnonzero(block == low)
        right = left if within else np.flatnonzero(block != low)
        one, two = [], []
        for k, i in enumerate(left):
            j = right[k + 1 :] if within else right
            j = j[label[j] != label[i]]
            j = j[_shares(marks[j], marks[i]) >= LEAST]
            one.append(np.full(len(j), i))
            two.append(j)
        used, place = np.unique(np.concatenate([*one, *two, np.empty(0, np.int64)]).astype(np.int64), return_inverse=True)
        text = table["text"]
        sets = [np.unique(simhash.shingle_hashes(text[int(i)].as_py(), WORDS)) for i in used]
        found = _joined(place[: len(place) // 2], place[len(place) // 2 :], sets, np.unique(label[used], return_inverse=True)[1])
        return pa.table({c: pa.array([int(node[used[p[k]]]) for p in found], pa.int64()) for k, c in enumerate("ab")})

    texts = _texts(docs, nodes, spread.select("node").distinct()).select("node", "text").mapInArrow(sketched, "node bigint, text string, sketch binary")
    return staged(spread.join(texts, "node").groupBy("key", "low", "high").applyInArrow(run, "a bigint, b bigint").distinct())


def _joined(a: np.ndarray, b: np.ndarray, sets: list[np.ndarray], group: np.ndarray) -> list[tuple[int, int]]:
    """Pairs out of (a, b), places in sets, that are alike, as many as join all that are; group: numbers of groups joined before."""
    sizes = np.array([len(x) for x in sets])
    ends = np.cumsum(sizes)
    numbers = np.unique(np.concatenate(sets), return_inverse=True)[1] if len(sets) else np.empty(0, np.int64)
    own = [numbers[e - n : e] for n, e in zip(sizes, ends)]
    seen = np.zeros(int(numbers.max(initial=-1)) + 1, bool)
    group, out = group.copy(), []
    order = np.argsort(a, kind="stable")
    for at in np.split(order, np.flatnonzero(np.diff(a[order])) + 1) if len(order) else []:
        i = a[at[0]]
        seen[own[i]] = True
        for j in b[at]:
            # The sizes alone can show that a pair isn't alike.
            if group[i] == group[j] or min(sizes[i], sizes[j]) < SIMILARITY * max(sizes[i], sizes[j]):
                continue
            both = int(np.count_nonzero(seen[own[j]]))
            if both >= SIMILARITY * (sizes[i] + sizes[j] - both):
                out.append((i, j))
                group[group == group[j]] = group[i]
        seen[own[i]] = False
    return out


def _alike(pairs: DataFrame, nodes: DataFrame, docs: DataFrame) -> DataFrame:
    """Those of pairs (a, b; distinct, staged) whose sets of shingles reach the similarity, as far as they join more than others do.

    Nodes that pairs connect lie together: small groups of them share a key, large ones are dealt to blocks, and each two blocks have a key.
    """
    label = staged(components(pairs))
    size = label.groupBy("label").agg(F.ceil(F.count("*") / SETS).alias("blocks"))
    packs = max(1, -(-label.count() // SETS))
    place = staged(label.join(size, "label").withColumn("block", F.pmod(F.xxhash64("node", F.lit(9)), "blocks")))
    end = lambda c: place.select(F.col("node").alias(c), F.col("block").alias(f"{c}_block"))
    low, high = F.least("a_block", "b_block"), F.greatest("a_block", "b_block")
    key = F.when(F.col("blocks") == 1, F.pmod(F.xxhash64("label"), F.lit(packs))).otherwise(F.xxhash64("label", low, high))
    keyed = pairs.join(place.select(F.col("node").alias("a"), "label", "blocks", F.col("block").alias("a_block")), "a").join(end("b"), "b")
    keyed = staged(keyed.select(key.alias("key"), "a", "b"))
    drop_staged(place)
    needed = staged(keyed.select(F.col("key").alias("at"), F.explode(F.array("a", "b")).alias("node")).distinct())
    texts = _texts(docs, nodes, needed)

    def run(pairs: pa.Table, held: pa.Table) -> pa.Table:
        sets = {}
        for node, text in zip(held["node"].to_pylist(), held["text"]):
            if node not in sets:
                shingles = np.unique(simhash.shingle_hashes(text.as_py(), WORDS))
                # Rows of one id with other texts are other nodes.
                if _node(shingles) == node:
                    sets[node] = shingles
        order = np.array(sorted(sets), np.int64)
        a, b = (np.searchsorted(order, pairs[c].to_numpy()) for c in ("a", "b"))
        found = _joined(a, b, [sets[k] for k in order.tolist()], np.arange(len(order)))
        return pa.table({c: pa.array([int(order[p[k]]) for p in found], pa.int64()) for k, c in enumerate("ab")})

    out = staged(keyed.groupBy("key").cogroup(texts.groupBy("at")).applyInArrow(run, "a bigint, b bigint"))
    for done in (keyed, label):
        drop_staged(done)
    return out


def groups(docs: DataFrame) -> DataFrame:
    """doc_id, component_id (the lowest doc_id of the group) of every row with an id."""
    rows = staged(banded(docs.filter("doc_id is not null")))
    nodes = staged(rows.groupBy("node").agg(F.min("doc_id").alias("first"), F.first("size").alias("size"), F.first("bands").alias("bands")))
    # Texts with near fingerprints: the lowest node of a fingerprint stands for it.
    prints = staged(rows.groupBy("fp").agg(F.min("node").alias("lead")))
    same = rows.select("fp", "node").distinct().join(prints, "fp").filter("node <> lead").select(F.col("node").alias("a"), F.col("lead").alias("b"))
    lead = lambda c: prints.select(F.col("fp").alias(c), F.col("lead").alias(f"n{c}"))
    near = simhash.links(prints.select("fp")).join(lead("a"), "a").join(lead("b"), "b").select(F.col("na").alias("a"), F.col("nb").alias("b"))
    pairs, many = _pairs(nodes)
    alike = _alike(pairs, nodes, docs)
    drop_staged(pairs)
    label = staged(components(alike.unionByName(same).unionByName(near)))
    if not many.isEmpty():
        late = _across(many, label, nodes, docs)
        label = components(late.unionByName(label.select(F.col("node").alias("a"), F.col("label").alias("b"))))
    named = nodes.select("node", "first").join(label, "node", "left").withColumn("label", F.coalesce("label", "node"))
    least = named.groupBy("label").agg(F.min("first").alias("component_id"))
    return rows.select("doc_id", "node").join(named.select("node", "label").join(least, "label"), "node").select("doc_id", "component_id")


def deduplicated(docs: DataFrame) -> DataFrame:
    """docs without all documents but one of each group."""
    found = staged(groups(docs))
    stays = found.filter("doc_id = component_id").select("doc_id")
    goes = staged(found.filter("doc_id <> component_id").select("doc_id").distinct().join(stays, "doc_id", "left_anti").select(F.col("doc_id").alias("__gone")))
    # What the filter doesn't pass stays without a shuffle.
    rows = _flagged(docs.withColumn("__gone", F.col("doc_id")), "__gone", goes).drop("__gone")
    unsure = rows.filter("__likely").join(goes, F.col("doc_id") == F.col("__gone"), "left_anti")
    return rows.filter(~F.col("__likely")).unionByName(unsure).drop("__likely")
