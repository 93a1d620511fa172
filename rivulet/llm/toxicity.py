"""A bidirectional gated recurrent network with attention pooling over word and character inputs, trained in numpy.

A text is lower-cased, cut at white space and read in overlapping windows of WINDOW words, STRIDE apart, to its end. A
word's input is its own vector (words of the training sample; one shared vector for others) beside the mean vector of its hashed
character 3-, 4- and 5-grams with end marks, so unseen forms count too. Two gated recurrent layers read each window in
either direction; attention pools their states; a logistic unit gives the window's score. A text's score is the
highest of its windows.

Training takes at most SAMPLE_ROWS labelled rows of label 1 and CLEAN_SHARE times as many of label 0, those with the
lowest hashes of their ids. Labels belong to texts, not windows: a first
phase gives random windows the label of their text, later ones train on each text's highest window (and, of clean texts, a random one too).

Defined cases: null, empty or blank text is one window without words; a null or repeated id is a row like any other; without labelled rows of
both classes every score is the share of label 1, 0 if there are none; null labels are left out; extra columns are ignored.
"""

from __future__ import annotations

import pickle
import re
import uuid
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import release, text_batches

WINDOW, STRIDE, SAMPLE_ROWS, CLEAN_SHARE, THRESHOLD = 64, 48, 600, 3, 0.7
WORD_SIZE, CHAR_SIZE, HIDDEN, ATTENTION, CHAR_BUCKETS, GRAMS = 8, 8, 8, 8, 1 << 15, (3, 4, 5)
DECAY = 0.02
CACHED_WORDS, PART_WORDS, WINDOWS_AT_ONCE = 300_000, 20_000, 2048
EDGES = re.compile(r"^[^\w]+|[^\w]+$")


def windows(n: int) -> np.ndarray:
    """First words of the windows over n words."""
    return np.arange(0, max(1, n - WINDOW + STRIDE), STRIDE)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-x))


def _summed(rows: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """Sums of the rows by place."""
    return np.stack([np.bincount(at, weights=rows[:, j], minlength=n) for j in range(rows.shape[1])], axis=1).astype(np.float32)


class GatedNetwork:
    """Parameters, and the passes over batches of windows."""

    def __init__(self, vocabulary: dict[str, int], seed: int = 7):
        rng = np.random.default_rng(seed)
        put = lambda *shape: (rng.standard_normal(shape) / np.sqrt(shape[0])).astype(np.float32)
        size, h = WORD_SIZE + CHAR_SIZE, HIDDEN
        self.key, self.vocabulary = uuid.uuid4().hex, vocabulary
        self.p = {"word": rng.standard_normal((len(vocabulary) + 1, WORD_SIZE)).astype(np.float32) * 0.3, "char": rng.standard_normal((CHAR_BUCKETS, CHAR_SIZE)).astype(np.float32) * 0.5}
        for d in "fb":
            self.p |= {f"x{d}": put(size, 3 * h), f"h{d}": put(h, 3 * h), f"c{d}": np.zeros(3 * h, np.float32)}
        self.p |= {"wa": put(2 * h, ATTENTION), "va": put(ATTENTION), "wo": put(2 * h), "bo": np.zeros(1, np.float32)}

    # Inputs of words

    def grams(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Character buckets of the words' grams, word by word, and the number of each word's grams (one at least)."""
        codes = np.frombuffer("".join(f"<{w}>" for w in words).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
        sizes = np.array([len(w) + 2 for w in words])
        left = np.repeat(np.cumsum(sizes), sizes) - np.arange(len(codes))
        table = np.full((len(codes), len(GRAMS)), -1, np.int64)
        for j, n in enumerate(GRAMS):
            hashed = np.full(len(codes), n, np.uint64)
            for k in range(n):
                hashed = (hashed * np.uint64(1_000_003)) ^ np.roll(codes, -k)
            hashed *= np.uint64(0x9E3779B97F4A7C15)
            table[:, j] = np.where(left >= n, (hashed >> np.uint64(40)) % np.uint64(CHAR_BUCKETS), -1)
        inside = table >= 0
        per_word = np.add.reduceat(inside.sum(1), np.cumsum(sizes) - sizes)
        return table[inside].astype(np.int32), per_word

    def rows(self, words: list[str]) -> np.ndarray:
        """Rows of the word table."""
        return np.array([self.vocabulary.get(w, 0) for w in words], np.int64)

    def vectors(self, rows: np.ndarray, grams: np.ndarray, per_word: np.ndarray) -> np.ndarray:
        chars = np.add.reduceat(self.p["char"].take(grams, 0), np.cumsum(per_word) - per_word, axis=0) / per_word[:, None]
        return np.concatenate([self.p["word"].take(rows, 0), chars.astype(np.float32)], axis=1)

    def inputs(self, words: list[str]) -> np.ndarray:
        """Vectors of distinct words."""
        bare = [w if w.isalnum() else EDGES.sub("", w) or w for w in words]
        return self.vectors(self.rows(bare), *self.grams(bare))

    # Passes; arrays are time first

    def _read(self, gates: np.ndarray, d: str, mask: np.ndarray, keep: list | None) -> np.ndarray:
        """States of one direction; gates: the inputs' part of the gates, (time, windows, 3 * HIDDEN)."""
        h, u = np.zeros((gates.shape[1], HIDDEN), np.float32), self.p[f"h{d}"]
        states = np.empty((*gates.shape[:2], HIDDEN), np.float32)
        for t in range(len(gates)) if d == "f" else range(len(gates) - 1, -1, -1):
            own = h @ u
            zr = _sigmoid(gates[t, :, : 2 * HIDDEN] + own[:, : 2 * HIDDEN])
            z, r = zr[:, :HIDDEN], zr[:, HIDDEN:]
            n = np.tanh(gates[t, :, 2 * HIDDEN :] + r * own[:, 2 * HIDDEN :])
            if keep is not None:
                keep.append((t, h, z, r, n, own[:, 2 * HIDDEN :]))
            h = (n + z * (h - n)) * mask[t]
            states[t] = h
        return states

    def forward(self, gates_f: np.ndarray, gates_b: np.ndarray, mask: np.ndarray, keep: dict | None = None) -> np.ndarray:
        """Logits of windows; mask: (time, windows, 1), 1 where there is a word."""
        steps = {"f": [], "b": []} if keep is not None else {"f": None, "b": None}
        states = np.concatenate([self._read(gates_f, "f", mask, steps["f"]), self._read(gates_b, "b", mask, steps["b"])], axis=2)
        a = np.tanh(states.reshape(-1, 2 * HIDDEN) @ self.p["wa"]).reshape(*states.shape[:2], ATTENTION)
        e = a @ self.p["va"] + (mask[:, :, 0] - 1) * 1e4
        w = np.exp(e - e.max(0))
        w /= w.sum(0)
        pooled = np.einsum("tbh,tb->bh", states, w)
        if keep is not None:
            keep |= {"steps": steps, "states": states, "a": a, "w": w, "pooled": pooled}
        return pooled @ self.p["wo"] + self.p["bo"][0]

    def gradients(self, x: np.ndarray, at: np.ndarray, mask: np.ndarray, y: np.ndarray) -> tuple[dict, np.ndarray, float]:
        """Gradients of the mean cross entropy; those for x (the vectors of distinct words); the loss. at: (time, windows) rows of x."""
        keep: dict = {}
        logits = self.forward(*((x @ self.p[f"x{d}"] + self.p[f"c{d}"])[at] for d in "fb"), mask, keep)
        prob = _sigmoid(logits)
        delta = ((prob - y) / len(y)).astype(np.float32)
        g = {"wo": keep["pooled"].T @ delta, "bo": np.array([delta.sum()], np.float32)}
        d_pooled = delta[:, None] * self.p["wo"]
        states, w, a = keep["states"], keep["w"], keep["a"]
        d_w = np.einsum("tbh,bh->tb", states, d_pooled)
        d_e = w * (d_w - (w * d_w).sum(0))
        g["va"] = np.einsum("tba,tb->a", a, d_e)
        d_a = d_e[:, :, None] * self.p["va"] * (1 - a * a)
        g["wa"] = states.reshape(-1, 2 * HIDDEN).T @ d_a.reshape(-1, ATTENTION)
        d_states = w[:, :, None] * d_pooled + d_a @ self.p["wa"].T
        dx = np.zeros_like(x)
        for i, d in enumerate("fb"):
            u, back, d_u = self.p[f"h{d}"], np.zeros((states.shape[1], HIDDEN), np.float32), np.zeros((HIDDEN, 3 * HIDDEN), np.float32)
            d_gates = np.zeros((*at.shape, 3 * HIDDEN), np.float32)
            for t, h, z, r, n, own_n in reversed(keep["steps"][d]):
                dh = (d_states[t, :, i * HIDDEN : (i + 1) * HIDDEN] + back) * mask[t]
                dn = dh * (1 - z) * (1 - n * n)
                dz = dh * (h - n) * z * (1 - z)
                dr = dn * own_n * r * (1 - r)
                d_own = np.concatenate([dz, dr, dn * r], axis=1)
                d_gates[t] = np.concatenate([dz, dr, dn], axis=1)
                d_u += h.T @ d_own
                back = dh * z + d_own @ u.T
            flat = d_gates.reshape(-1, 3 * HIDDEN)
            by_word = _summed(flat, at.ravel(), len(x))
            g |= {f"h{d}": d_u, f"x{d}": x.T @ by_word, f"c{d}": flat.sum(0)}
            dx += by_word @ self.p[f"x{d}"].T
        return g, dx, float(-np.mean(y * np.log(prob + 1e-7) + (1 - y) * np.log(1 - prob + 1e-7)))


def logits_of(net: GatedNetwork, found: list[np.ndarray], table: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Logits of all windows of texts, and the number of the text of each; found: rows of the texts' words in the tables of gate inputs."""
    starts = [windows(len(ids)) for ids in found]
    owner = np.repeat(np.arange(len(found)), [len(s) for s in starts])
    first = np.cumsum([0, *map(len, found)])
    flat = np.concatenate([*found, np.zeros(WINDOW, np.int32)])
    begin = np.concatenate(starts) + first[owner]
    size = np.minimum(WINDOW, first[owner + 1] - begin)
    out = np.empty(len(owner), np.float32)
    for at in range(0, len(owner), WINDOWS_AT_ONCE):
        part = slice(at, at + WINDOWS_AT_ONCE)
        steps = np.arange(max(1, int(size[part].max())))[:, None]
        mask = (steps < size[part]).astype(np.float32)[:, :, None]
        ids = np.where(mask[:, :, 0] > 0, flat[np.minimum(begin[part] + steps, len(flat) - 1)], 0)
        if not len(table["f"]):
            gates = [np.zeros((*ids.shape, 3 * HIDDEN), np.float32)] * 2
        else:
            gates = [table[d].take(ids.ravel(), 0).reshape(*ids.shape, -1) for d in "fb"]
        out[part] = net.forward(*gates, mask)
    return out, owner


class Scorer:
    """Scores texts; remembers the gate inputs of frequent words."""

    def __init__(self, net: GatedNetwork):
        self.net, self.rows = net, {}
        self.table = {d: np.zeros((0, 3 * HIDDEN), np.float32) for d in "fb"}

    def _ids(self, texts: list[str | None]) -> tuple[list[np.ndarray], dict[str, np.ndarray]]:
        """Row numbers of every text's words in the tables of gate inputs; the last row stands for no word."""
        words = [(t or "").lower().split() for t in texts]
        found = [list(map(self.rows.get, own)) for own in words]
        new: dict[str, int] = {}
        for own, ids in zip(words, found):
            if None in ids:
                for k, x in enumerate(ids):
                    if x is None:
                        ids[k] = len(self.rows) + new.setdefault(own[k], len(new))
        table = self.table
        if new:
            x = self.net.inputs(list(new))
            table = {d: np.concatenate([table[d], x @ self.net.p[f"x{d}"] + self.net.p[f"c{d}"]]) for d in "fb"}
            if len(self.rows) + len(new) <= CACHED_WORDS:
                base = len(self.rows)
                self.rows.update((w, base + i) for w, i in new.items())
                self.table = table
        return [np.array(ids, np.int32) for ids in found], table

    def window_logits(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Logits of all windows of the texts, and the number of the text of each."""
        return logits_of(self.net, *self._ids(texts))

    def scores(self, texts: list[str | None]) -> np.ndarray:
        if not texts:
            return np.zeros(0)
        logits, owner = self.window_logits(texts)
        top = np.full(len(texts), -np.inf, np.float32)
        np.maximum.at(top, owner, logits)
        return _sigmoid(top.astype(np.float64))


def train(texts: list[str | None], labels: np.ndarray, steps_each: int = 160, batch: int = 96, rate: float = 0.01, seed: int = 7) -> GatedNetwork:
    """Fits the network, in steps_each batches at least in either phase; texts and labels are the sample, in a fixed order."""
    rng = np.random.default_rng(seed)
    number: dict[str, int] = {}
    ids = [np.array([number.setdefault(w, len(number)) for w in (t or "").lower().split()], np.int32) for t in texts]
    bare = [EDGES.sub("", w) or w for w in number] or [""]
    del number
    among = np.zeros(len(bare), np.int64)
    for own in ids:
        among[np.unique(own)] += 1
    seen: Counter = Counter()
    for w, n in zip(bare, among.tolist()):
        seen[w] += n
    net = GatedNetwork({w: i + 1 for i, w in enumerate(sorted(w for w, n in seen.items() if n > 1))}, seed)
    del seen
    moments = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in net.p.items()}
    step = 0
    # Words are taken in parts, so that their grams' hashes don't lie in memory all at once.
    parts = [net.grams(bare[at : at + PART_WORDS]) for at in range(0, len(bare), PART_WORDS)]
    all_rows, all_grams, n_grams = net.rows(bare), np.concatenate([g for g, _ in parts]), np.concatenate([n for _, n in parts])
    del parts, bare
    first_gram = np.cumsum(n_grams) - n_grams

    def gate_tables() -> dict[str, np.ndarray]:
        table = {d: np.empty((len(all_rows), 3 * HIDDEN), np.float32) for d in "fb"}
        for at in range(0, len(all_rows), PART_WORDS):
            own, low = slice(at, at + PART_WORDS), first_gram[at]
            x = net.vectors(all_rows[own], all_grams[low : low + n_grams[own].sum()], n_grams[own])
            for d in "fb":
                table[d][own] = x @ net.p[f"x{d}"] + net.p[f"c{d}"]
        return table

    weak_epochs = max(4, -(-steps_each * batch // sum(min(3, len(windows(len(x)))) for x in ids)))
    epochs = weak_epochs + max(4, -(-steps_each * batch // (2 * len(ids))))
    moments = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in net.p.items()}
    step = 0
    for epoch in range(epochs):
        chosen: list[tuple[int, int]] = []
        if epoch >= weak_epochs:
            logits, owner = logits_of(net, ids, gate_tables())
            begins = np.concatenate([windows(len(x)) for x in ids])
            order = np.lexsort((-logits, owner))
            lead = order[np.r_[True, owner[order][1:] != owner[order][:-1]]]
            chosen += [(int(owner[k]), int(begins[k])) for k in lead]
        for i, own in enumerate(ids):
            starts = windows(len(own))
            if epoch < weak_epochs:
                chosen += [(i, int(s)) for s in rng.choice(starts, min(3, len(starts)), replace=False)]
            elif not labels[i]:
                chosen.append((i, int(rng.choice(starts))))
        chosen = [chosen[k] for k in rng.permutation(len(chosen))]
        for at in range(0, len(chosen), batch):
            part = chosen[at : at + batch]
            size = np.array([min(WINDOW, len(ids[i]) - s) for i, s in part])
            steps = max(1, int(size.max()))
            place = np.zeros((steps, len(part)), np.int64)
            for k, (i, s) in enumerate(part):
                place[: size[k], k] = ids[i][s : s + size[k]]
            mask = (np.arange(steps)[:, None] < size).astype(np.float32)[:, :, None]
            used, place = np.unique(place, return_inverse=True)
            # Some words are read by their characters alone, so that these are learnt as well.
            rows, per_word = np.where(rng.random(len(used)) < 0.3, 0, all_rows[used]), n_grams[used]
            grams = all_grams[np.repeat(first_gram[used] - np.cumsum(per_word) + per_word, per_word) + np.arange(per_word.sum())]
            x = net.vectors(rows, grams, per_word)
            g, dx, _ = net.gradients(x, place.reshape(steps, len(part)), mask, labels[[i for i, _ in part]].astype(np.float32))
            g["word"] = _summed(dx[:, :WORD_SIZE], rows, len(net.p["word"]))
            g["char"] = _summed(np.repeat(dx[:, WORD_SIZE:] / per_word[:, None], per_word, axis=0), grams, CHAR_BUCKETS)
            step += 1
            for k, v in g.items():
                m, s = moments[k]
                m += 0.1 * (v - m)
                s += 0.01 * (v * v - s)
                net.p[k] *= 1 - DECAY * rate
                net.p[k] -= rate * (1 - epoch / (epochs + 2)) * (m / (1 - 0.9**step)) / (np.sqrt(s / (1 - 0.99**step)) + 1e-6)
    return net


def held_out(doc_id) -> "F.Column":
    """Remainder 1 of crc32(doc_id as text) by 3: rows that training never sees; false for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def sample(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> DataFrame:
    """text and y of at most `rows` documents of label 1, and CLEAN_SHARE times as many of label 0, that aren't held out; in one partition, in a fixed order."""
    known = labels.select(F.col("doc_id"), F.col("toxic").cast("int").alias("y")).filter("y in (0, 1) and doc_id is not null").filter(~held_out(F.col("doc_id")))
    rank = F.xxhash64(F.col("doc_id"), F.lit(3))
    some = None
    for y in (0, 1):
        lowest = known.filter(F.col("y") == y).groupBy("doc_id", "y").agg(F.min(rank).alias("r")).orderBy("r", "doc_id").limit(rows if y else CLEAN_SHARE * rows)
        some = lowest if some is None else some.unionByName(lowest)
    # At most (1 + CLEAN_SHARE) * rows ids: a bound that doesn't depend on the tables.
    found = docs.select("doc_id", "text").join(F.broadcast(some), "doc_id")
    return found.repartition(1).sortWithinPartitions("r", "y", "doc_id", "text").select("text", "y")


def fit(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> GatedNetwork | float:
    """The network, or the share of label 1 where the sample holds one class only. One task trains; the driver gets the parameters alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts: list[str | None] = []
        labels: list[int] = []
        for batch in batches:
            texts += batch.column(0).to_pylist()
            labels += batch.column(1).to_pylist()
        y = np.array(labels)
        made = train(texts, y) if len(set(labels)) > 1 else float(y.mean()) if labels else 0.0
        texts.clear()
        release()
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(made)], pa.binary())], names=["net"])

    made = sample(docs, labels, rows).mapInArrow(run, "net binary").first()
    return pickle.loads(made["net"]) if made else 0.0


_SCORERS: dict[str, Scorer] = {}


def _scorer(net: GatedNetwork) -> Scorer:
    """One for all tasks of a Python worker."""
    if net.key not in _SCORERS:
        _SCORERS.clear()
        _SCORERS[net.key] = Scorer(net)
    return _SCORERS[net.key]


def score(docs: DataFrame, net: GatedNetwork | float, carry: list[str] | None = None) -> DataFrame:
    """The columns `carry` (doc_id if not given) of every row of docs, and __score."""
    carry = ["doc_id"] if carry is None else carry
    read = carry if "text" in carry else [*carry, "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in text_batches(batches):
            texts = batch.column(read.index("text")).to_pylist()
            found = np.full(len(texts), net) if isinstance(net, float) else _scorer(net).scores(texts)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(carry)], pa.array(found, pa.float64())], names=[*carry, "__score"])

    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return docs.select(*read).mapInArrow(run, f"{fields}, __score double")
