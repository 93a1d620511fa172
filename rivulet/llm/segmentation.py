"""SentencePiece encoding and decoding, and distinct sampled segmentations by a perturbed best-first search.

The lattice of a text has a node before every character and an arc for every piece of the vocabulary that the text spells there, byte
pieces where a character has none. A segmentation's probability is proportional to the product of its pieces' weights, 1 / (2 + rank) by
the vocabulary's order. No piece spans two characters that don't stand next to each other in any piece, so texts are cut there, and lattices are made once per
distinct stretch, with each arc's probability given its node (from sums over all ways onward), and a text's lattice is theirs one after another.

Sampling k segmentations without replacement follows the Gumbel top-k search: the whole space gets a perturbed bound, its best
segmentation is drawn arc by arc and keeps the bound; what branches off at any arc is a region of its own, whose bound is a Gumbel
variable with the region's log mass, truncated at that of the region it came from. The region with the highest bound is split next.
So segmentations come in falling perturbed order, all distinct, and the search touches arcs of drawn paths only. With kappa, the bound of what is left
after the k-th, 1 - exp(-exp(log_prob - kappa)) is a segmentation's inclusion score. All random numbers are hashes
of the seed, the row's key and the place in the text.

Defined cases: null or empty text has one segmentation, without pieces; a text with fewer than k segmentations gives all of them, with inclusion score
1; rows with equal ids and texts give equal samples; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import lru_cache
from math import exp, log

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame

from .common import text_batches

SAMPLES, SEED, CACHED_STRETCHES, ADDED, LONG, BLANK = 2, 20_240_601, 180_000, 5_000, 100, "▁"
_GOLD, _M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _uniform(keys: np.ndarray, places: np.ndarray, draw: int) -> np.ndarray:
    """Numbers in (0, 1) from keys, places and the number of the draw."""
    x = keys + (places.astype(np.uint64) * np.uint64(64) + np.uint64(draw)) * _GOLD
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(12)).astype(np.float64) / 2.0**52 + 2.0**-54


class _Grown:
    """A numpy array that grows at its end."""

    def __init__(self, kind: str):
        self.data, self.n = np.empty(1 << 12, kind), 0

    def extend(self, values: list | np.ndarray) -> None:
        end = self.n + len(values)
        if end > len(self.data):
            held, self.data = self.data, np.empty(max(end, len(self.data) * 3 // 2), self.data.dtype)
            self.data[: self.n] = held[: self.n]
        self.data[self.n : end] = values
        self.n = end


class Lattices:
    """Stretches' lattices in flat arrays. Nodes: first arc. Arcs: piece, next node (-1: the stretch's end), log of the probability, running sum of a node's probabilities."""

    def __init__(self, model_path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=model_path)
        m = self.model
        self.bytes = [0] * 256
        self.pieces: dict[str, int] = {}
        for i in range(m.get_piece_size()):
            if m.is_byte(i):
                self.bytes[int(m.id_to_piece(i)[3:5], 16)] = i
            elif not (m.is_control(i) or m.is_unknown(i) or m.is_unused(i)):
                self.pieces[m.id_to_piece(i)] = i
        least = min(self.pieces.values())
        self.weight = {i: -log(2 + i - least) for i in self.pieces.values()}
        self.byte_weight = -log(2 + m.get_piece_size())
        self.longest = max(map(len, self.pieces))
        #: Numbers of the characters in pieces, by code point (0: in none), and which two stand next to each other in any piece.
        letters = sorted({c for p in self.pieces for c in p})
        self.number = np.zeros(0x110000, np.int16)
        self.number[[ord(c) for c in letters]] = np.arange(1, len(letters) + 1)
        self.adjacent = np.zeros((len(letters) + 1, len(letters) + 1), bool)
        pairs = np.array(sorted({x for p in self.pieces for x in zip(map(ord, p), map(ord, p[1:]))}), np.int64).reshape(-1, 2)
        self.adjacent[self.number[pairs[:, 0]], self.number[pairs[:, 1]]] = True
        #: By length: sorted hashes of all beginnings of pieces, and the piece (-1: none ends there) and its weight in that order.
        self.hashed: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = [(np.zeros(0, np.uint64),) * 3]
        for n in range(1, self.longest + 1):
            own = list({p[:n] for p in self.pieces if len(p) >= n})
            codes = np.frombuffer("".join(own).encode("utf-32-le"), "<u4").astype(np.uint64).reshape(-1, n)
            h = np.zeros(len(own), np.uint64)
            for j in range(n):
                h = h * _M1 + codes[:, j]
            order = np.argsort(h)
            ids = np.array([self.pieces.get(own[i], -1) for i in order.tolist()], np.int32)
            self.hashed.append((h[order], ids, np.array([self.weight.get(i, -np.inf) for i in ids.tolist()])))
        self.clear()

    def cut(self, texts: pa.Array) -> tuple[pa.Array, np.ndarray, np.ndarray, np.ndarray]:
        """The distinct stretches of texts, the number of each text's stretches, which they are and where they begin in their text, text by text."""
        spelt = pc.replace_substring(pc.fill_null(texts, ""), " ", BLANK)
        spelt = pa.concat_arrays([pc.if_else(pc.equal(spelt, ""), "", pc.binary_join_element_wise(BLANK, spelt, ""))])
        edges = np.concatenate([[0], np.cumsum(pc.binary_length(spelt).to_numpy(zero_copy_only=False))]).astype(np.int64)
        held = spelt.buffers()[2]
        data = np.frombuffer(held, np.uint8)[: edges[-1]] if held is not None else np.zeros(0, np.uint8)
        codes = np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), "<u4")
        at = np.concatenate([np.flatnonzero((data & 0xC0) != 0x80), edges[-1:]])
        number = self.number[codes]
        begins = np.ones(len(codes), bool)
        begins[1:] = ~self.adjacent[number[:-1], number[1:]]
        first = np.searchsorted(at, edges)
        begins[first[:-1][np.diff(edges) > 0]] = True
        starts = np.flatnonzero(begins)
        offsets = np.concatenate([at[starts], edges[-1:]]).astype(np.int32)
        coded = pc.dictionary_encode(pa.StringArray.from_buffers(len(starts), pa.py_buffer(offsets), pa.py_buffer(data)))
        count = np.diff(np.searchsorted(starts, first))
        return coded.dictionary, count, coded.indices.to_numpy().astype(np.int64), starts - np.repeat(first[:-1], count)

    def clear(self) -> None:
        self.known: dict[str, int] = {}
        self.first, self.piece, self.to, self.log_q, self.upto = _Grown("i4"), _Grown("i4"), _Grown("i4"), _Grown("f8"), _Grown("f4")

    def mark(self) -> tuple[int, ...]:
        return len(self.known), *(x.n for x in (self.first, self.piece, self.to, self.log_q, self.upto))

    def back(self, mark: tuple[int, ...]) -> None:
        """Forgets what has come since a mark: the first stretches, mostly frequent ones, stay."""
        for _ in range(len(self.known) - mark[0]):
            self.known.popitem()
        for held, n in zip((self.first, self.piece, self.to, self.log_q, self.upto), mark[1:]):
            held.n = n

    def _add_many(self, stretches: list[str]) -> list[int]:
        """The first nodes of stretches of at most LONG characters."""
        sizes = np.array([len(s) for s in stretches])
        text = "".join(stretches)
        codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
        n, base, arc_base, widest = len(codes), self.first.n, self.piece.n, min(self.longest, int(sizes.max()))
        left = np.repeat(np.cumsum(sizes), sizes) - np.arange(n)
        piece, weight = np.full((n, widest), -1, np.int32), np.full((n, widest), -np.inf)
        # Places at which a piece can still go on.
        at, h = np.arange(n), np.zeros(n, np.uint64)
        for size in range(1, widest + 1):
            long = left[at] >= size
            at, h = at[long], h[long]
            h = h * _M1 + codes[at + (size - 1)]
            keys, ids, weights = self.hashed[size]
            k = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
            on = keys[k] == h
            at, h, k = at[on], h[on], k[on]
            piece[at, size - 1], weight[at, size - 1] = ids[k], weights[k]
        chained: list[tuple[int, bytes]] = []
        for i in np.flatnonzero(piece[:, 0] < 0).tolist():
            spelt = text[i].encode("utf-8", "surrogatepass")
            piece[i, 0], weight[i, 0] = self.bytes[spelt[0]], len(spelt) * self.byte_weight
            if len(spelt) > 1:
                chained.append((i, spelt))
        onward, log_q, chance = np.zeros(n + widest), np.full((n, widest), -np.inf), np.zeros((n, widest))
        order = np.argsort(left, kind="stable")
        edges = np.searchsorted(left[order], np.arange(1, int(left.max()) + 2))
        for d in range(1, int(left.max()) + 1):
            at, most = order[edges[d - 1] : edges[d]], min(d, widest)
            after = onward[at[:, None] + np.arange(1, most + 1)]
            if most == d:
                after[:, d - 1] = 0.0
            ways = weight[at, :most] + after
            top = ways.max(1, keepdims=True)
            shares = np.exp(ways - top)
            total = shares.sum(1, keepdims=True)
            own = top + np.log(total)
            onward[at] = own[:, 0]
            log_q[at, :most] = ways - own
            chance[at, :most] = shares / total
        there = piece >= 0
        upto = np.cumsum(chance, axis=1)
        upto[np.arange(n), widest - 1 - there[:, ::-1].argmax(1)] = 2.0
        to = base + np.arange(n)[:, None] + np.arange(1, widest + 1)
        to[left[:, None] == np.arange(1, widest + 1)] = -1
        first = arc_base + np.cumsum(there.sum(1)) - there.sum(1)
        extra: tuple[list, ...] = ([], [], [])
        arcs = arc_base + int(there.sum())
        for i, spelt in chained:
            # Byte pieces one after another: further nodes with a single arc each.
            after, to[i, 0] = int(to[i, 0]), base + n + len(extra[0])
            for k in range(1, len(spelt)):
                extra[0].append(arcs + len(extra[1]))
                extra[1].append(self.bytes[spelt[k]])
                extra[2].append(after if k + 1 == len(spelt) else base + n + len(extra[0]))
        for held, new in ((self.first, [first, extra[0]]), (self.piece, [piece[there], extra[1]]), (self.to, [to[there], extra[2]]), (self.log_q, [np.minimum(log_q[there], 0.0), np.zeros(len(extra[1]))]), (self.upto, [upto[there], np.full(len(extra[1]), 2.0)])):
            held.extend(np.concatenate(new))
        return (base + np.cumsum(sizes) - sizes).tolist()

    def _add(self, stretch: str) -> int:
        """The first node of a stretch of any length."""
        n, base, arc = len(stretch), self.first.n, self.piece.n
        onward = [0.0] * (n + 1)
        nodes: list[list[tuple[int, int, float]]] = [[]] * n
        chains: list[tuple[int, bytes, int]] = []
        get = self.pieces.get
        for i in range(n - 1, -1, -1):
            own = []
            for j in range(i + 1, min(n, i + self.longest) + 1):
                p = get(stretch[i:j])
                if p is not None:
                    own.append((p, j, self.weight[p] + onward[j]))
            if not own or own[0][1] != i + 1:
                spelt = stretch[i].encode("utf-8", "surrogatepass")
                # Byte pieces one after another: further nodes with a single arc each.
                own.append((self.bytes[spelt[0]], i + 1 if len(spelt) == 1 else -2 - len(chains), len(spelt) * self.byte_weight + onward[i + 1]))
                if len(spelt) > 1:
                    chains.append((i, spelt, 0))
            top = max(w for _, _, w in own)
            onward[i] = top + log(sum(exp(w - top) for _, _, w in own))
            nodes[i] = own
        starts, at = [], n
        for _, spelt, _ in chains:
            starts.append(at)
            at += len(spelt) - 1
        first, piece, to, log_q, upto = [], [], [], [], []
        for i, own in enumerate(nodes):
            first.append(arc + len(piece))
            total = 0.0
            for k, (p, j, w) in enumerate(own):
                q = w - onward[i]
                total = total + exp(q) if k + 1 < len(own) else 2.0
                piece.append(p)
                to.append(base + (starts[-2 - j] if j < -1 else j) if j != n else -1)
                log_q.append(min(q, 0.0))
                upto.append(total)
        for i, spelt, _ in chains:
            for k in range(1, len(spelt)):
                first.append(arc + len(piece))
                piece.append(self.bytes[spelt[k]])
                last = k + 1 == len(spelt)
                to.append((base + i + 1 if i + 1 < n else -1) if last else base + len(first))
                log_q.append(0.0)
                upto.append(2.0)
        for held, new in ((self.first, first), (self.piece, piece), (self.to, to), (self.log_q, log_q), (self.upto, upto)):
            held.extend(new)
        return base

    def nodes(self, distinct: list[str]) -> np.ndarray:
        """The first nodes of distinct stretches."""
        found = list(map(self.known.get, distinct))
        if None in found:
            # Those of like lengths are added together, as tables are as wide as the longest among them.
            new = sorted([(len(s), i, s) for i, (s, x) in enumerate(zip(distinct, found)) if x is None])
            short = [x for x in new if x[0] <= LONG]
            for at in range(0, len(short), ADDED):
                part = short[at : at + ADDED]
                for (_, i, s), node in zip(part, self._add_many([s for *_, s in part])):
                    self.known[s] = found[i] = node
            for _, i, s in new[len(short) :]:
                self.known[s] = found[i] = self._add(s)
        return np.array(found, np.int64)

    def walk(self, start: np.ndarray, place: np.ndarray, keys: np.ndarray, draw: int) -> tuple[np.ndarray, np.ndarray]:
        """Arcs drawn from every start node to its stretch's end, in order, and the number of arcs of each. place: of the start nodes in their texts."""
        first, to, upto = self.first.data, self.to.data, self.upto.data
        at, who, node, steps = place.astype(np.int64), np.arange(len(start)), start, []
        while len(who):
            u = _uniform(keys[who], at[who] + (node - start[who]), draw)
            arc = first[node]
            late = np.flatnonzero(upto[arc] <= u)
            while len(late):
                arc[late] += 1
                late = late[upto[arc[late]] <= u[late]]
            steps.append((who, arc))
            node = to[arc]
            on = node >= 0
            who, node = who[on], node[on]
        count = np.zeros(len(start), np.int64)
        for who, _ in steps:
            count[who] += 1
        begin = np.cumsum(count) - count
        arcs = np.empty(int(count.sum()), np.int64)
        for k, (who, arc) in enumerate(steps):
            arcs[begin[who] + k] = arc
        return arcs, count


@lru_cache(1)
def lattices(model_path: str) -> Lattices:
    """One for all tasks of a Python worker."""
    return Lattices(model_path)


def marked(text: str) -> str:
    """The text as the vocabulary spells it."""
    return (BLANK + text.replace(" ", BLANK)) if text else ""


def _truncated(mass: np.ndarray, bound: np.ndarray | float, u: np.ndarray) -> np.ndarray:
    """Gumbel variables with location mass, given that they are at most bound."""
    with np.errstate(over="ignore", invalid="ignore"):
        return np.where(mass > -np.inf, mass - np.log(np.exp(mass - bound) - np.log(u)), -np.inf)


class _Paths:
    """Drawn paths of many texts in flat arrays, each with the bounds of what branches off at its arcs.

    texts: of the paths; ends: where each path ends; since: from which arc on regions branch off; gumbel: perturbed values.
    """

    def __init__(self, lat: Lattices, keys: np.ndarray, texts: np.ndarray, arcs: np.ndarray, nodes: np.ndarray, ends: np.ndarray, since: np.ndarray, gumbel: np.ndarray, draw: int):
        self.arcs, self.nodes, self.ends, self.begins, self.gumbel = arcs, nodes, ends, np.concatenate([[0], ends[:-1]]), gumbel
        sizes = ends - self.begins
        self.log_q = lat.log_q.data[arcs]
        # Sums are taken path by path, so that they don't depend on what else is in the batch.
        self.upto = np.concatenate([np.cumsum(self.log_q[a:b]) for a, b in zip(self.begins.tolist(), ends.tolist())]) if len(arcs) else np.zeros(0)
        self.log_prob = np.zeros(len(texts))
        self.log_prob[sizes > 0] = self.upto[ends[sizes > 0] - 1]
        place = np.arange(len(arcs)) - np.repeat(self.begins, sizes)
        mass, late = np.full(len(arcs), -np.inf), (place >= np.repeat(since, sizes)) & (self.log_q < 0)
        own = self.log_q[late]
        mass[late] = self.upto[late] - own + np.log(-np.expm1(own))
        self.bounds = np.full(len(arcs), -np.inf)
        owner = np.repeat(np.arange(len(texts)), sizes)[late]
        self.bounds[late] = _truncated(mass[late], gumbel[owner], _uniform(keys[texts][owner], place[late], draw))

    def best(self, i: int) -> tuple[float, int]:
        """The highest bound on path i, and its arc's place in the flat arrays."""
        a, b = int(self.begins[i]), int(self.ends[i])
        if a == b:
            return -np.inf, a
        k = a + int(self.bounds[a:b].argmax())
        return float(self.bounds[k]), k


def _best(paths: list[tuple[_Paths, int]]) -> tuple[float, _Paths, int, int] | None:
    """Of one text's paths the highest bound, with its path and its arc's place; None if nothing branches off any more. The earlier path wins a tie."""
    found = None
    for held, i in paths:
        bound, k = held.best(i)
        if bound > (found[0] if found else -np.inf):
            found = bound, held, i, k
    return found


def _branch(lat: Lattices, held: _Paths, k: int, t: int, key: np.uint64, left_out: list[int], bound: float, draw: int) -> int:
    """Draws another arc at place k of the flat arrays, the t-th of its path, and bounds what is left there."""
    first = last = int(lat.first.data[held.nodes[k]])
    while lat.upto.data[last] < 1.5:
        last += 1
    free = [a for a in range(first, last + 1) if a not in left_out]
    q = np.exp(lat.log_q.data[free])
    u = _uniform(np.array([key, key]), np.array([t, t]), draw)
    after = _uniform(np.array([key]), np.array([t]), draw + 1)
    arc = free[min(int(np.searchsorted(np.cumsum(q), float(u[0]) * q.sum(), "right")), len(free) - 1)]
    left_out.append(arc)
    rest = q.sum() - np.exp(lat.log_q.data[arc])
    mass = held.upto[k] - held.log_q[k] + log(rest) if len(free) > 1 and rest > 0 else -np.inf
    held.bounds[k] = _truncated(np.array([mass]), bound, after)[0]
    return arc


class Samples:
    """The samples of a batch of texts: per text its paths in falling order, and kappa."""

    def __init__(self, lat: Lattices, texts: pa.Array, keys: np.ndarray, k: int = SAMPLES):
        mark = lat.mark()
        # Places are those of characters; further nodes of bytes have no choice, so theirs may meet others'.
        distinct, count, which, place = lat.cut(texts)
        begin = np.cumsum(count) - count
        start = lat.nodes(distinct.to_pylist())[which]
        owner = np.repeat(np.arange(len(count)), count)
        arcs, n = lat.walk(start, place, keys[owner], 0)
        edge = np.concatenate([[0], np.cumsum(n)])
        roots = -np.log(-np.log(_uniform(keys, np.zeros(len(count), np.int64), 63)))
        every = np.arange(len(count))
        drawn = _Paths(lat, keys, every, arcs, _nodes(lat, arcs, start, n), edge[begin + count], np.zeros(len(count), np.int64), roots, 1)
        paths = [[(drawn, i)] for i in range(len(count))]
        left_out: list[dict] = [{} for _ in paths]
        for r in range(1, k):
            todo: list[tuple] = []
            starts, places = [], []
            for i, own in enumerate(paths):
                found = _best(own) if len(own) == r else None
                if found is None:
                    continue
                bound, held, j, at = found
                a = int(held.begins[j])
                arc = _branch(lat, held, at, at - a, keys[i], left_out[i].setdefault((id(held), at), [int(held.arcs[at])]), bound, 4 * r)
                # The stretch of the arc: the arcs before it that end one.
                skip = int(np.count_nonzero(lat.to.data[held.arcs[a:at]] < 0))
                rest = slice(begin[i] + skip, begin[i] + count[i])
                own_starts, own_places = start[rest].copy(), place[rest].copy()
                on = int(lat.to.data[arc])
                if on >= 0:
                    own_places[0] += on - own_starts[0]
                    own_starts[0] = on
                else:
                    own_starts, own_places = own_starts[1:], own_places[1:]
                todo.append((i, held, a, at, arc, bound, len(own_starts)))
                starts.append(own_starts)
                places.append(own_places)
            if not todo:
                break
            which_text = np.array([t[0] for t in todo])
            tail_sizes = np.array([t[6] for t in todo])
            flat = np.concatenate(starts)
            tails, m = lat.walk(flat, np.concatenate(places), np.repeat(keys[which_text], tail_sizes), 4 * r + 2)
            tail_nodes = _nodes(lat, tails, flat, m)
            ends = np.concatenate([[0], np.cumsum(m)])[np.concatenate([[0], np.cumsum(tail_sizes)])].tolist()
            new_arcs, new_nodes = [], []
            for (_, held, a, at, arc, _, _), x, y in zip(todo, ends, ends[1:]):
                new_arcs += held.arcs[a:at], (arc,), tails[x:y]
                new_nodes += held.nodes[a : at + 1], tail_nodes[x:y]
            since = np.array([at - a + 1 for _, _, a, at, *_ in todo])
            sizes = since + np.diff(ends)
            drawn = _Paths(lat, keys, which_text, np.concatenate(new_arcs).astype(np.int64), np.concatenate(new_nodes), np.cumsum(sizes), since, np.array([t[5] for t in todo]), 4 * r + 3)
            for j, t in enumerate(todo):
                paths[t[0]].append((drawn, j))
        self.paths = paths
        self.kappa = [found[0] if (found := _best(own)) else -np.inf for own in paths]
        self.pieces = {id(held): lat.piece.data[held.arcs] for held in {id(h): h for own in paths for h, _ in own}.values()}
        if len(lat.known) > CACHED_STRETCHES:
            lat.back(mark)

    def of(self, i: int) -> list[tuple[np.ndarray, float, float, float]]:
        """ids, log_prob, perturbed value and inclusion score of text i's segmentations in falling order."""
        out = []
        for held, j in self.paths[i]:
            log_prob = float(held.log_prob[j])
            score = 1.0 if self.kappa[i] == -np.inf else float(-np.expm1(-np.exp(min(log_prob - self.kappa[i], 700.0))))
            out.append((self.pieces[id(held)][held.begins[j] : held.ends[j]], log_prob, float(held.gumbel[j]), score))
        return out


def sample(lat: Lattices, texts: list[str | None], keys: np.ndarray, k: int = SAMPLES) -> list[list[tuple[np.ndarray, float, float, float]]]:
    """Per text its segmentations in falling order: ids, log_prob, perturbed value, inclusion score."""
    found = Samples(lat, pa.array(texts, pa.string()), keys, k)
    return [found.of(i) for i in range(len(texts))]


def _nodes(lat: Lattices, arcs: np.ndarray, start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """The node that each arc leaves."""
    out = np.empty(len(arcs), np.int64)
    out[1:] = lat.to.data[arcs[:-1]]
    out[np.cumsum(count) - count] = start
    return out


def _key(doc_id, seed: int) -> int:
    return xxhash.xxh64_intdigest(str(doc_id).encode(), seed)


def sampled(docs: DataFrame, model_path: str, k: int = SAMPLES, seed: int = SEED, with_ids: bool = True) -> DataFrame:
    """doc_id, sample (0 first), n_pieces, ids_crc32, log_prob, perturbed, inclusion and, if asked for, ids: up to k distinct segmentations of every row."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "sample", "n_pieces", "ids_crc32", "log_prob", "perturbed", "inclusion"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lat = lattices(model_path)
        for batch in text_batches(batches, max_chars=1_500_000):
            keys = np.array([_key(x, seed) for x in batch.column(0).to_pylist()], np.uint64)
            found = Samples(lat, batch.column(1), keys, k)
            rows = [(i, j, *own) for i in range(batch.num_rows) for j, own in enumerate(found.of(i))]
            columns = [batch.column(0).take(pa.array([r[0] for r in rows], pa.int64())), pa.array([r[1] for r in rows], pa.int32()), pa.array([len(r[2]) for r in rows], pa.int64()), pa.array([zlib.crc32(r[2]) for r in rows], pa.int64()), *(pa.array([r[c] for r in rows], pa.float64()) for c in (3, 4, 5))]
            if with_ids:
                edges = np.cumsum([0, *(len(r[2]) for r in rows)])
                columns.append(pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.array(np.concatenate([np.zeros(0, np.int32), *(r[2] for r in rows)]))))
            yield pa.RecordBatch.from_arrays(columns, names=names + ["ids"] * with_ids)

    fields = f"doc_id {kind}, sample int, n_pieces bigint, ids_crc32 bigint, log_prob double, perturbed double, inclusion double" + ", ids array<int>" * with_ids
    return docs.select("doc_id", "text").mapInArrow(run, fields)


def encoded(docs: DataFrame, model_path: str) -> DataFrame:
    """doc_id, ids: the model's own segmentation of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = lattices(model_path).model
        for batch in text_batches(batches):
            ids = model.encode([t or "" for t in batch.column(1).to_pylist()], num_threads=1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def decoded(rows: DataFrame, model_path: str) -> DataFrame:
    """doc_id, text of rows (doc_id, ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = lattices(model_path).model
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([model.decode(x or []) for x in batch.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return rows.select("doc_id", "ids").mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, text string")
