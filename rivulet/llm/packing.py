"""Sum-of-squares packing of token pieces into fixed-length training sequences.

Each document becomes its token ids and one end id; only documents longer than a sequence are cut, into full pieces
and a last, shorter one. Pieces are dealt by a hash of their place in the input into groups of bounded size. Within a group they are placed in
decreasing length: a piece goes into the open sequence, or a new one, for which the sum over all gaps of the squared
count of open sequences with that gap becomes smallest. What a group leaves partly filled is placed once more, whole
sequences of a group as items, so the loss per group doesn't add up.

Defined cases: null or empty text gives one piece that holds the end id alone; rows with equal doc_id, null ids included,
are separate documents; an empty table gives no rows; other columns of the input are ignored.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import staged, text_batches

#: Tokens in a sequence, and the id that ends a document.
SEQUENCE_TOKENS, END_ID = 4096, 1
#: Pieces that one task packs at a time; partly filled sequences fuller than this share stay as they are.
GROUP_PIECES, SETTLED_SHARE = 16_384, 0.97
#: Strings remembered, and characters in them, up to which more are added; strings encoded at once; bytes of text taken at once.
CACHED_WORDS, CACHED_CHARS, JOINED_WORDS, BATCH_CHARS = 400_000, 12_000_000, 256, 5_000_000


#: A word of letters with marks of punctuation after it.
TAILED = re.compile(r"([^\W\d_]+)([!-&(-/:-@\[-`{-~]+)")


class WordCachedTokenizer:
    """Token ids by a `tokenizers` file, remembered for blank-separated strings.

    The vocabulary's tokenizer drops white space and never merges across it, so a text's ids are those of its
    blank-separated strings one after another. Strings are made distinct per batch by Arrow, so only those cost Python time; ids lie in
    one flat array. Unknown strings of letters are encoded many at a time: each is one pre-token, whose last
    id ends a word, so the ids can be told apart; where their number shows that one isn't, they are encoded singly.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab()
        self.ends_word = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends_word[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        #: Row of every known string in the tables of where its ids begin and how many they are.
        self.known: dict[str, int] = {"": 0}
        self.ids, self.begin, self.size, self.chars = np.empty(0, "<u4"), np.zeros(1, np.int64), np.zeros(1, np.int64), 0

    def _ids_of(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """ids of distinct strings: all of them, where each string's begin, and their number."""
        letters = [k for k, w in enumerate(words) if w.isalpha()]
        other = [k for k, w in enumerate(words) if not w.isalpha()]
        flat, size, order, at = [], [], [], range(0, len(letters), JOINED_WORDS)
        groups = [letters[i : i + JOINED_WORDS] for i in at]
        for group, x in zip(groups, self.tokenizer.encode_batch_fast([" ".join([words[k] for k in g]) for g in groups], add_special_tokens=False)):
            ids = np.array(x.ids, "<u4")
            ends = np.flatnonzero(self.ends_word[ids]) + 1
            if len(ends) == len(group):
                flat.append(ids)
                size.append(np.diff(ends, prepend=0))
                order += group
            else:
                other += group
        singly = [x.ids for x in self.tokenizer.encode_batch_fast([words[k] for k in other], add_special_tokens=False)]
        flat.append(np.fromiter(chain.from_iterable(singly), "<u4"))
        size = np.concatenate([*size, np.fromiter(map(len, singly), np.int64, len(singly))])
        place = np.empty(len(words), np.int64)
        place[order + other] = np.arange(len(words))
        return np.concatenate(flat), (np.cumsum(size) - size)[place], size[place]

    def _add(self, missing: list[str]) -> dict[str, int]:
        """Rows of strings that aren't known, put behind the known ones. They stay known while there is room, else until the next call."""
        known, n = self.known, len(self.begin)
        new: dict[str, int] = {}
        rows: dict[str, int] = {}
        joint: list[str] = []
        parts: list[int] = []

        def row(unit: str) -> int:
            found = known.get(unit)
            return new.setdefault(unit, n + len(new)) if found is None else found

        for word in missing:
            tail = TAILED.fullmatch(word)
            if tail and tail[1].isalpha() and "<|" not in word:
                joint.append(word)
                parts += row(tail[1]), row(tail[2])
            else:
                rows[word] = row(word)
        ids, begin, size = self._ids_of(list(new))
        self._append(ids, begin, size)
        if joint:
            sizes = self.size[parts]
            ends = np.cumsum(sizes)
            self._append(self._gathered(np.array(parts)), (ends - sizes)[::2], sizes[::2] + sizes[1::2])
            rows.update(zip(joint, range(n + len(new), n + len(new) + len(joint))))
        if len(known) < CACHED_WORDS and self.chars < CACHED_CHARS:
            known.update(rows | new)
            self.chars += sum(map(len, rows))
        return rows

    def _append(self, ids: np.ndarray, begin: np.ndarray, size: np.ndarray) -> None:
        self.begin, self.size = np.concatenate([self.begin, begin + len(self.ids)]), np.concatenate([self.size, size])
        self.ids = np.concatenate([self.ids, ids])

    def _gathered(self, rows: np.ndarray) -> np.ndarray:
        """The ids of rows one after another."""
        sizes = self.size[rows]
        ends = np.cumsum(sizes)
        return self.ids[np.repeat(self.begin[rows] - ends + sizes, sizes) + np.arange(int(sizes.sum()))]

    def encode(self, texts: pa.Array) -> list[np.ndarray]:
        """The 32-bit ids of each text."""
        strings = pc.split_pattern(pc.replace_substring(pc.fill_null(texts, ""), "\n", " "), " ")
        coded = pc.dictionary_encode(strings.flatten())
        # ASCII strings in lower case, as the vocabulary reads them; those that may hold a special token as they are.
        words = [w.lower() if w.isascii() and "<|" not in w else w for w in coded.dictionary.to_pylist()]
        rows = list(map(self.known.get, words))
        before = len(self.known), self.ids, self.begin, self.size
        if None in rows:
            added = self._add(list(dict.fromkeys(w for w, x in zip(words, rows) if x is None)))
            rows = [added[w] if x is None else x for w, x in zip(words, rows)]
        which = np.array(rows, np.int64)[coded.indices.to_numpy()]
        ids = self._gathered(which)
        upto = np.cumsum(np.concatenate([[0], self.size[which]]))[strings.offsets.to_numpy() - strings.offsets[0].as_py()]
        if len(self.known) == before[0]:
            _, self.ids, self.begin, self.size = before
        return [ids[a:b] for a, b in zip(upto.tolist(), upto[1:].tolist())]


@lru_cache(1)
def word_cached_tokenizer(path: str) -> WordCachedTokenizer:
    """One for all tasks of a Python worker."""
    return WordCachedTokenizer(path)


def token_pieces(docs: DataFrame, tokenizer_path: str, with_ids: bool = True) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 and, if asked for, ids of every piece of every document."""
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids
    end = np.array([END_ID], "<u4")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = word_cached_tokenizer(tokenizer_path)
        for batch in text_batches(batches, max_chars=BATCH_CHARS):
            rows: dict[str, list] = {k: [] for k in ("row", "piece", "start", "length", "ids_crc32", "ids")}
            for row, ids in enumerate(tokenizer.encode(batch.column(1))):
                ids = np.concatenate([ids, end])
                for piece, at in enumerate(range(0, len(ids), SEQUENCE_TOKENS)):
                    own = ids[at : at + SEQUENCE_TOKENS]
                    for k, v in (("row", row), ("piece", piece), ("start", at), ("length", len(own)), ("ids_crc32", zlib.crc32(own))):
                        rows[k].append(v)
                    if with_ids:
                        rows["ids"].append(own.view("<i4"))
            columns = [batch.column(0).take(pa.array(rows["row"], pa.int64())), pa.array(rows["piece"], pa.int32()), *(pa.array(rows[k], pa.int64()) for k in ("start", "length", "ids_crc32"))]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            if with_ids:
                columns, names = [*columns, pa.array(rows["ids"], pa.list_(pa.int32()))], [*names, "ids"]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    return docs.select("doc_id", "text").mapInArrow(cut, schema)


def sum_of_squares(lengths: np.ndarray, capacity: int = SEQUENCE_TOKENS) -> tuple[np.ndarray, np.ndarray]:
    """The sequence and the offset in it of each item; items are placed from the longest to the shortest."""
    counts = np.zeros(capacity + 1, np.int64)  # open sequences by gap; a full or an untouched one isn't counted
    open_by_gap: dict[int, list[int]] = {}
    sequence, offset, made = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64), 0
    for i in np.argsort(-lengths, kind="stable"):
        w = int(lengths[i])
        gap = 0
        if w < capacity:
            there = counts[w:capacity]
            change = 2 * (counts[: capacity - w] - there) + 2
            change[0] -= 1  # a sequence that becomes full adds no count
            change[there == 0] = np.iinfo(np.int64).max
            best = int(np.argmin(change))
            if change[best] <= 2 * counts[capacity - w] + 1:
                gap = w + best
        if gap:
            which = open_by_gap[gap].pop()
            counts[gap] -= 1
        else:
            which, gap, made = made, capacity, made + 1
        sequence[i], offset[i] = which, capacity - gap
        if gap > w:
            counts[gap - w] += 1
            open_by_gap.setdefault(gap - w, []).append(which)
    return sequence, offset


def _dealt(df: DataFrame, rows: int) -> DataFrame:
    """grp: a hash of a row's place in the input over so many groups that each has about GROUP_PIECES rows; so equal or null ids don't lie together."""
    return df.withColumn("grp", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(max(1, -(-rows // GROUP_PIECES)))))


def place(pieces: DataFrame) -> DataFrame:
    """pieces (doc_id, piece, start, length, ...) with sequence_id and offset. The input should be staged: it is read three times."""
    kept = [c for c in pieces.columns if c not in ("grp", "sequence_id", "offset")]
    pieces = pieces.select(*kept)
    kind = pieces.schema["doc_id"].dataType.simpleString()

    def first(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["length", "doc_id", "piece"], ascending=[False, True, True], kind="stable")
        bins, at = sum_of_squares(rows["length"].to_numpy())
        fill = np.bincount(bins, rows["length"].to_numpy()).astype(np.int64)
        return rows.assign(bin=bins, offset=at, fill=fill[bins])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    packed = staged(_dealt(pieces, pieces.count()).groupBy("grp").applyInPandas(first, f"{fields}, grp bigint, bin bigint, offset bigint, fill bigint"))

    def again(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["fill", "grp", "bin"], ascending=[False, True, True], kind="stable")
        bins, at = sum_of_squares(rows["fill"].to_numpy())
        return rows.assign(bin2=bins, shift=at)[["grp", "bin", "grp2", "bin2", "shift"]]

    partly = staged(packed.filter(F.col("fill") <= int(SETTLED_SHARE * SEQUENCE_TOKENS)).select("grp", "bin", "fill").distinct())
    joined = staged(_dealt(partly.withColumnRenamed("grp", "g"), partly.count()).withColumnsRenamed({"grp": "grp2", "g": "grp"}).groupBy("grp2").applyInPandas(again, "grp bigint, bin bigint, grp2 bigint, bin2 bigint, shift bigint"))
    moved = F.col("grp2").isNotNull()
    return packed.join(joined, ["grp", "bin"], "left").select(
        *kept,
        # Numbers below 0 are those of the second placement.
        F.when(moved, -1 - (F.col("grp2") * F.lit(1 << 32) + F.col("bin2"))).otherwise(F.col("grp") * F.lit(1 << 32) + F.col("bin")).alias("sequence_id"),
        (F.col("offset") + F.coalesce("shift", F.lit(0))).alias("offset"),
    )


def pack(docs: DataFrame, tokenizer_path: str, with_ids: bool = True) -> DataFrame:
    """Every piece of docs (doc_id, text) with its ids and its place."""
    return place(staged(token_pieces(docs, tokenizer_path, with_ids)))


def sequences(placed: DataFrame) -> DataFrame:
    """sequence_id, n_tokens and ids of every packed sequence, from pack(..., with_ids=True); a group is one sequence, so at most SEQUENCE_TOKENS ids."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "ids")))
    return placed.groupBy("sequence_id").agg(F.flatten(F.transform(parts, lambda x: x["ids"])).alias("ids"), F.sum("length").alias("n_tokens"))
