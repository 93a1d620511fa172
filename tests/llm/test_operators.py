"""Each operator against brute force or an exact round trip, with nulls, empty and odd texts, ties and clashing columns."""

from __future__ import annotations

import hashlib
import random
import zlib
from collections import Counter, defaultdict
from math import exp

import numpy as np
from rivulet import _tokenizer_assets
import pytest
import xxhash

from rivulet.llm import extraction, neardup, packing, quality, segmentation, sharding, simhash, syncmers, toxicity, urlfilter, warc

DOCS = "doc_id bigint, text string, lang string, source string, fingerprint string, kept int"


def text_of(rng: random.Random, n: int, words: int = 400) -> str:
    made = " ".join(f"{'aeiou'[rng.randrange(5)]}{rng.randrange(words)}x" for _ in range(n))
    return made.replace(" a1", "\na1")


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(1)
    base = [text_of(rng, rng.randint(60, 300)) for _ in range(30)]
    texts = [None, "", "  \n\t ", "one", "two words", "Ünïcode ß 中文 🙂 text\x0bwith\x1cbreaks", "<|endoftext|> in a text", *base, base[0], base[0], base[1] + " end", base[2].upper(), "y" * 3000, text_of(rng, 9000)]
    return [(i, t, "en", "s", "clash", 7) for i, t in enumerate(texts)] + [(None, "no id here", None, None, "c", 1), (3, "one", "en", "s", "c", 1)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


TOKENIZER, PIECES = _tokenizer_assets.path("word_bpe_49k.json"), _tokenizer_assets.path("piece_bpe_32k.model")


def test_packing(docs, rows, empty):
    from tokenizers import Tokenizer

    reference = Tokenizer.from_file(TOKENIZER)
    found = [r.asDict() for r in packing.pack(docs, TOKENIZER).collect()]
    want = Counter()
    for doc_id, text, *_ in rows:
        ids = [*reference.encode(text or "", add_special_tokens=False).ids, 1]
        for piece, at in enumerate(range(0, len(ids), 4096)):
            own = ids[at : at + 4096]
            want[doc_id, piece, at, len(own), zlib.crc32(np.array(own, "<u4").tobytes())] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in found) == want
    by_sequence = defaultdict(list)
    for r in found:
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by_sequence.values():
        parts.sort()
        assert [o for o, _ in parts] == list(np.cumsum([0, *(n for _, n in parts)])[:-1]) and sum(n for _, n in parts) <= 4096
    assert len(by_sequence) <= -(-sum(r["length"] for r in found) // 4096) + 1
    assert packing.pack(empty, TOKENIZER).count() == 0


def test_packing_of_equal_ids_in_bounded_groups(spark, monkeypatch):
    monkeypatch.setattr(packing, "GROUP_PIECES", 50)
    docs = spark.createDataFrame([(None, f"word {i} " * (i % 40 + 1), 1, 2) for i in range(600)], "doc_id bigint, text string, grp int, bin int")
    found = packing.pack(docs, TOKENIZER, with_ids=False).collect()
    dealt = Counter(r["grp"] for r in packing._dealt(docs.drop("grp"), 600).collect())
    assert len(found) == 600 and len(dealt) == 12 and max(dealt.values()) < 100


def test_tokens_of_odd_words():
    import pyarrow as pa
    from tokenizers import Tokenizer

    reference = Tokenizer.from_file(TOKENIZER)
    odd = ["H\u0331ello", "K\u0307 \u0130stanbul \u01f0 Tx\u0308 \u212a \u0958 word.", "a\x00b <|ENDOFTEXT|> <|endoftext|>x <|endoftext|>", "it's IT'S don't. can't!! \u00bd\u00bd. x\u00b2 12ab,", "\u0301abc \u4e2d\u6587. \ufb01ne. \u2167.", "", None, "  two  blanks\tand\r\ntabs ", "x" * 5000]
    tokenizer = packing.WordCachedTokenizer(TOKENIZER)
    for _ in range(2):
        found = tokenizer.encode(pa.array(odd)[1:])
        assert [x.tolist() for x in found] == [reference.encode(t or "", add_special_tokens=False).ids for t in odd[1:]]


def test_sum_of_squares_choice():
    rng = np.random.default_rng(2)
    lengths = rng.integers(1, 40, 200)
    bins, at = packing.sum_of_squares(lengths, 40)
    gaps: list[int] = []
    for i in np.argsort(-lengths, kind="stable"):
        w = int(lengths[i])

        def squares(after: list[int]) -> int:
            return sum(n * n for g, n in Counter(after).items() if 0 < g < 40)

        ways = [squares([g - w if k == j else g for k, g in enumerate(gaps)]) for j in range(len(gaps)) if gaps[j] >= w] + [squares([*gaps, 40 - w])]
        used = [k for k, b in enumerate(bins) if b == bins[i]]
        before = gaps[bins[i]] if bins[i] < len(gaps) else None
        chosen = squares([g - w if k == bins[i] else g for k, g in enumerate(gaps)]) if before is not None else squares([*gaps, 40 - w])
        assert chosen == min(ways) and used
        if before is None:
            gaps.append(40)
        assert at[i] == 40 - gaps[bins[i]]
        gaps[bins[i]] -= w
    assert min(gaps) >= 0


def brute_fingerprint(text: str | None, n: int = 3) -> int:
    words = (text or "").encode().lower().split()
    grams = [b" ".join(words[i : i + n]) for i in range(max(1, len(words) - n + 1))] if words else []
    ones = [sum(xxhash.xxh64_intdigest(g, 42) >> b & 1 for g in grams) for b in range(64)]
    return sum(1 << b for b in range(64) if 2 * ones[b] > len(grams))


def brute_components(prints: list[int]) -> list[int]:
    lead = list(range(len(prints)))

    def find(x: int) -> int:
        while lead[x] != x:
            x = lead[x]
        return x

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 2:
                a, b = find(i), find(j)
                lead[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(prints))]


def test_simhash(docs, rows, empty):
    found = Counter(tuple(r) for r in simhash.near_duplicates(docs).collect())
    prints = [brute_fingerprint(t) for _, t, *_ in rows]
    groups = brute_components(prints)
    least = defaultdict(list)
    for (doc_id, *_), g in zip(rows, groups):
        least[g] += [doc_id] if doc_id is not None else []
    want = Counter((r[0], f"{p:016x}", min(least[g]) if least[g] else None) for r, p, g in zip(rows, prints, groups))
    assert found == want
    assert simhash.near_duplicates(empty).count() == 0


def test_simhash_crowds(spark, monkeypatch):
    """Dense neighbourhoods, with either way of linking."""
    rng = random.Random(4)
    centre = rng.getrandbits(64)
    prints = {centre}
    for _ in range(400):
        x = rng.choice([centre, rng.getrandbits(64)])
        for _ in range(rng.randint(1, 5)):
            x ^= 1 << rng.randrange(64)
        prints.add(x)
    ordered = sorted(prints)
    groups = brute_components(ordered)
    want = {(i, g) for i, g in enumerate(groups)}
    signed = [(i, x - (1 << 64) if x >> 63 else x) for i, x in enumerate(ordered)]
    for crowd in (4, 10_000):
        monkeypatch.setattr(simhash, "CROWD", crowd)
        found = simhash.linked_components(spark.createDataFrame(signed, "doc_id bigint, fp bigint"))
        assert {(r["doc_id"], r["component_id"]) for r in found.collect()} == want


def test_near_duplicates_of_five_words(spark):
    rng = random.Random(6)
    docs, groups = [], {}
    for g in range(25):
        words = text_of(rng, 250, 5000).split()
        for c in range(rng.randint(1, 4)):
            own = list(words)
            for _ in range(2 * (c > 0)):
                own[rng.randrange(len(own))] = f"new{rng.randrange(10**6)}"
            docs.append((len(docs), " ".join(own)))
            groups[len(docs) - 1] = g
    half = docs[0][1].split()
    docs.append((len(docs), " ".join(half[:120] + text_of(rng, 130, 5000).split())))
    groups[len(docs) - 1] = -1
    kept = {r["doc_id"] for r in neardup.deduplicated(spark.createDataFrame(docs, "doc_id bigint, text string")).collect()}
    first = {}
    for d, g in groups.items():
        first.setdefault(g, d)
    assert kept == set(first.values())


def brute_force_groups(texts: dict[int, str]) -> dict[int, int]:
    """The lowest id of each text's group: all pairs by the Jaccard similarity of five-word shingles, or fingerprints within two bits."""
    sets = {d: set(simhash.shingle_hashes(x, 5).tolist()) for d, x in texts.items()}
    prints = {d: simhash.fingerprint(simhash.shingle_hashes(x, 5)) for d, x in texts.items()}
    low = {d: d for d in texts}
    for i in sorted(texts):
        for j in sorted(texts):
            both = len(sets[i] & sets[j]) if i < j else 0
            if i < j and low[i] != low[j] and (5 * both >= 4 * (len(sets[i]) + len(sets[j]) - both) or ((prints[i] ^ prints[j]) & (2**64 - 1)).bit_count() <= 2):
                old, new = max(low[i], low[j]), min(low[i], low[j])
                low = {d: new if x == old else x for d, x in low.items()}
    return low


def edited(rng: random.Random, words: list[str], n: int) -> str:
    """A copy with n spread words replaced: each takes five shingles out of the common ones."""
    own = list(words)
    for at in rng.sample(range(2, len(own) - 2, 5), n):
        own[at] = f"new{rng.randrange(10**9)}"
    return " ".join(own)


def test_near_duplicates_around_the_similarity(spark):
    """Pairs a little above and below 0.8, which estimates can't tell apart."""
    rng = random.Random(13)
    texts = {}
    for _ in range(90):
        words = text_of(rng, 300, 50000).split()
        for x in (" ".join(words), edited(rng, words, rng.choice([6, 7, 8]))):
            texts[len(texts)] = x
    found = {r["doc_id"]: r["component_id"] for r in neardup.groups(spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")).collect()}
    want = brute_force_groups(texts)
    assert found == want and 110 < len(set(want.values())) < 170


@pytest.mark.parametrize("blocks", [(1024, 256), (40, 30)])
def test_near_duplicates_in_a_star(spark, monkeypatch, blocks):
    """Copies at about 0.8 to one original and well below to each other share large buckets, whose hubs are mostly other copies."""
    monkeypatch.setattr(neardup, "BLOCK", blocks[0])
    monkeypatch.setattr(neardup, "SETS", blocks[1])
    rng = random.Random(12)
    words = text_of(rng, 300, 50000).split()
    texts = {i + 1: edited(rng, words, 6) for i in range(350)} | {i + 400: edited(rng, words, 7) for i in range(100)} | {900: " ".join(words)}
    found = {r["doc_id"]: r["component_id"] for r in neardup.groups(spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")).collect()}
    want = brute_force_groups(texts)
    assert found == want and len(set(want.values())) > 20


def test_segmentation_probabilities():
    lat = segmentation.Lattices(PIECES)
    text, n = "ab cé\n", 4000
    found = segmentation.sample(lat, [text] * n, np.array([segmentation._key(i, 1) for i in range(n)], np.uint64), 2)

    def ways(s: str) -> dict[tuple, float]:
        out = {}

        def go(i: int, ids: tuple, w: float) -> None:
            if i == len(s):
                out[ids] = w
                return
            single = False
            for j in range(i + 1, len(s) + 1):
                p = lat.pieces.get(s[i:j])
                if p is not None:
                    single |= j == i + 1
                    go(j, (*ids, p), w + lat.weight[p])
            if not single:
                spelt = s[i].encode()
                go(i + 1, (*ids, *(lat.bytes[b] for b in spelt)), w + len(spelt) * lat.byte_weight)

        go(0, (), 0.0)
        total = np.log(sum(exp(w) for w in out.values()))
        return {k: w - total for k, w in out.items()}

    exact = ways(segmentation.marked(text))
    first, second = Counter(tuple(r[0][0].tolist()) for r in found), Counter(tuple(r[1][0].tolist()) for r in found)
    for r in found[:200]:
        assert tuple(r[0][0].tolist()) != tuple(r[1][0].tolist()) and r[0][2] >= r[1][2]
        assert all(abs(exact[tuple(ids.tolist())] - lp) < 1e-9 and 0 < inc <= 1 for ids, lp, _, inc in r)
    for k, w in exact.items():
        p = exp(w)
        then = sum(exp(v) * p / (1 - exp(v)) for a, v in exact.items() if a != k)
        assert abs(first[k] / n - p) < 0.03 and abs(second[k] / n - then) < 0.04


def test_stretches_of_odd_texts():
    import pyarrow as pa

    lat = segmentation.Lattices(PIECES)
    odd = ["x", "a  b\n\n c ", " lead", "\n", "▁ a▁b", "", None, "\tt\x1dx 🙂🙂 中文é", "a" * 300 + "  \n▁", "word,### 12ab"]
    for texts in (odd, odd[5:7], odd[3:]):
        distinct, count, which, place = lat.cut(pa.array(odd[:1] + texts, pa.string())[1:])
        distinct, ends = distinct.to_pylist(), np.cumsum(count)
        parts = [[distinct[k] for k in which[e - n : e]] for e, n in zip(ends, count)]
        assert ["".join(own) for own in parts] == [segmentation.marked(t or "") for t in texts] and all(map(all, parts))
        assert place.tolist() == [k for own in parts for k in np.cumsum([0, *map(len, own)])[:-1]]
        # No piece spans a cut, and a cut is wherever none can.
        spans = {p[i : i + 2] for p in lat.pieces for i in range(len(p) - 1)}
        for own in parts:
            assert all(a[-1] + b[0] not in spans for a, b in zip(own, own[1:])) and all(s[i : i + 2] in spans for s in own for i in range(len(s) - 1))


def test_segmentation_round_trip(docs, rows, empty):
    found = segmentation.sampled(docs, PIECES, k=3)
    texts = {d: t or "" for d, t, *_ in rows if d is not None}
    decoded = segmentation.decoded(found.select("doc_id", "ids"), PIECES).collect()
    assert len(decoded) > 2 * len(rows) and all(texts[r["doc_id"]] == r["text"] for r in decoded if r["doc_id"] is not None)
    assert {r["text"] for r in segmentation.decoded(segmentation.encoded(docs, PIECES), PIECES).collect()} >= {"two words"}
    again = segmentation.sampled(docs.repartition(5), PIECES, k=3)
    digest = lambda df: Counter((r["doc_id"], r["sample"], r["ids_crc32"], r["n_pieces"]) for r in df.collect())
    assert digest(found) == digest(again)
    assert segmentation.sampled(empty, PIECES).count() == 0


def test_syncmers(spark, docs, rows, empty):
    t = next(t for _, t, *_ in rows if t and len(t) > 500)
    codes = syncmers.code_points(t)
    at, hashes = syncmers.anchors(codes)
    assert all(np.array_equal(syncmers.anchors(codes[p : p + syncmers.K])[1], hashes[i : i + 1]) for i, p in enumerate(at[:50]))
    assert 0.15 < len(at) / len(codes) < 0.35
    known = [(d, x or "") for d, x, *_ in rows]
    known.sort(key=lambda r: -(1 << 63) if r[0] is None else r[0])
    own = lambda x: syncmers.sketch(syncmers.anchors(syncmers.code_points(x))[1], x)
    want = Counter()
    for i, (d, x) in enumerate(known):
        y = known[(i + 1) % len(known)][1]
        cut = len(x) // 2
        edited = x[: len(x) - cut] + y[:cut]
        want[d, len(x), hashlib.sha256(edited.encode()).hexdigest(), syncmers.written(own(x)), syncmers.written(own(edited)), syncmers.likeness(own(x), own(edited)), syncmers.likeness(own(x), own(y))] += 1
    assert Counter(tuple(r) for r in syncmers.compared(docs).collect()) == want
    assert syncmers.compared(empty).count() == 0
    both = syncmers.text_anchors(docs)
    assert syncmers.matches(both, both).count() > 100


@pytest.mark.parametrize("size", [1, 7])
def test_syncmer_ranges(spark, monkeypatch, size):
    monkeypatch.setattr(syncmers, "RANGE_ROWS", size)
    rng = random.Random(size)
    texts = {3 * i: text_of(rng, rng.randint(0, 40)) for i in range(40)}
    found = {r["doc_id"]: r["edited_sha256"] for r in syncmers.compared(spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")).collect()}
    ids = sorted(texts)
    for i, d in enumerate(ids):
        x, y = texts[d], texts[ids[(i + 1) % len(ids)]]
        cut = len(x) // 2
        assert found[d] == hashlib.sha256((x[: len(x) - cut] + y[:cut]).encode()).hexdigest()


def pages_of(n: int) -> list[tuple]:
    return [(i, f"http://h{i % 7}.example.org/p{i}", f"<html>page {i} ü {'x' * (i % 50)}</html>") for i in range(n)] + [(n + 5, None, None), (3, "http://again", "")]


PAGES = "page_id bigint, url string, html string"


def test_merkle_audit(spark, monkeypatch, tmp_path):
    monkeypatch.setattr(warc, "ARCHIVE_RECORDS", 40)
    pages = spark.createDataFrame(pages_of(300), PAGES)
    records = warc.archived(pages)
    hurt = {7, 8, 131, 299}
    replica = warc.archived(spark.createDataFrame([(i, u, None if h is None else h.replace("page", "pagE") if i in hurt else h) for i, u, h in pages_of(300)], PAGES))
    assert {r["key"] for r in warc.audit(records, replica).filter("not intact").collect()} == hurt
    assert warc.audit(records, warc.archived(pages.repartition(3))).filter("not intact").count() == 0
    # A record that is missing moves all that follow in its archive.
    short = warc.audit(records, warc.archived(pages.filter("page_id <> 20"))).filter("not intact").collect()
    assert {r["archive"] for r in short} == {0} and min(r["number"] for r in short) >= 20
    assert warc.audit(warc.archived(pages.limit(0)), warc.archived(pages.limit(0))).count() == 0
    for compress in (True, False):
        place = f"{tmp_path}/{compress}"
        warc.write_files(pages, f"{place}/rows", compress=compress)
        data = warc.export_file(spark.read.parquet(f"{place}/rows"), 1)
        (tmp_path / f"{compress}.warc").write_bytes(data)
        read = {(r["offset"], r["length"], r["sha256"]) for r in warc.read_files(spark, f"{tmp_path}/{compress}.warc").collect()}
        assert read == {(r["offset"], r["length"], r["sha256"]) for r in records.filter("archive = 1").collect()}


def test_merkle_audit_of_surplus_records(spark, monkeypatch):
    monkeypatch.setattr(warc, "ARCHIVE_RECORDS", 40)
    pages = spark.createDataFrame(pages_of(300), PAGES)
    lost = "coalesce(page_id = 39 or page_id between 120 and 159 or page_id >= 298, false)"
    whole, part = warc.archived(pages), warc.archived(pages.filter(f"not {lost}"))
    n, found = whole.count(), warc.audit(part, whole)
    assert {r["key"] for r in found.filter("not intact").collect()} == {r["page_id"] for r in pages.filter(lost).collect()}
    assert found.count() == n and found.select("archive", "number").distinct().count() == n
    assert Counter(r["intact"] for r in warc.audit(whole.limit(0), whole).collect()) == {False: n}


def test_quality_counts_and_outliers(spark, docs, rows, empty, monkeypatch):
    import re

    found = Counter(tuple(r)[:7] for r in quality.quality(docs).collect())
    want = Counter()
    for d, t, *_ in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
        counts, covered = Counter(grams), set()
        for i, g in enumerate(grams):
            if counts[g] > 1:
                covered |= {i, i + 1, i + 2}
        want[d, len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(covered), len(words) < 50 or 100 * len(covered) > 50 * len(words)] += 1
    assert found == want
    assert quality.quality(empty).count() == 0
    rng = random.Random(8)
    many = [(i, text_of(rng, 120), "en", f"s{i % 2}") for i in range(300)] + [(1000 + i, " ".join(w + "%%%" for w in text_of(rng, 120).split()), "en", "s0") for i in range(40)]
    kept = {r["doc_id"] for r in quality.quality(spark.createDataFrame(many, "doc_id bigint, text string, lang string, source string")).filter("kept").collect()}
    assert kept == set(range(300))
    assert {r["doc_id"] for r in quality.keep(spark.createDataFrame(many, "doc_id bigint, text string, lang string, source string")).collect()} == kept
    # More groups than are broadcast.
    monkeypatch.setattr(quality, "FEW_GROUPS", 0)
    assert {r["doc_id"] for r in quality.keep(spark.createDataFrame(many, "doc_id bigint, text string, lang string, source string")).collect()} == kept


def test_quality_groups_with_nulls(spark):
    """Null sources and languages are groups of their own beside the language's and the whole's."""
    rng = random.Random(9)
    groups = [("en", None), ("en", "s"), ("en", "null"), (None, None), (None, "s")]
    rows = [(*groups[i % 5], (False,), [rng.gauss(i % 5, 1) for _ in range(4)]) for i in range(400)]
    stats = spark.createDataFrame(rows, "__lang string, __source string, __base struct<base_failed boolean>, __x array<double>")
    keys = [tuple(r) for r in stats.select(*quality.levels(stats["__lang"], stats["__source"])).distinct().collect()]
    narrow, wide = {k[0] for k in keys}, {k[1] for k in keys}
    assert len(narrow) == 5 and len(wide) == 2 and not narrow & wide and quality.fit(stats).count() == 5 + 2 + 1
    own = {r["key"]: r["m0"] for r in quality.fit(stats).collect()}
    first = {tuple(r)[:2]: tuple(r)[2] for r in stats.select("__lang", "__source", quality.levels(stats["__lang"], stats["__source"])[0]).distinct().collect()}
    assert all(abs(own[first[g]] - i) < 0.8 for i, g in enumerate(groups))


def test_minimum_covariance_determinant(spark):
    """Close to an exhaustive search by random starts in numpy."""
    from pyspark.sql import functions as F

    rng = np.random.default_rng(3)
    clean = rng.multivariate_normal([1.6, 0.3, 0.2, 0.3], np.diag([0.05, 0.03, 0.04, 0.05]) ** 2 + 0.0004, 300)
    x = np.concatenate([clean, rng.normal(1.0, 0.02, (90, 4))])
    got = quality.estimates(spark.createDataFrame([("g", r.tolist()) for r in x], "key string, __x array<double>")).first()
    best = None
    for _ in range(60):
        own = x[rng.choice(len(x), 6, replace=False)]
        for _ in range(15):
            m, v = own.mean(0), np.cov(own.T, bias=True) + np.diag(quality._RIDGE)
            d = np.einsum("ij,jk,ik->i", x - m, np.linalg.inv(v), x - m)
            own = x[np.argsort(d)[: (len(x) + 5) // 2]]
        det = np.linalg.det(np.cov(own.T, bias=True) + np.diag(quality._RIDGE))
        best = min(best or (det, None), (det, own.mean(0)), key=lambda b: b[0])
        best = best if best[1] is not None else (det, own.mean(0))
    assert np.allclose([got[f"m{i}"] for i in range(4)], best[1], atol=0.02)
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "i int, __x array<double>").crossJoin(F.broadcast(spark.createDataFrame([got])))
    far = {r["i"] for r in df.filter(quality.squared_distance(F.col("__x")) > quality.CUTOFF).collect()}
    assert far >= set(range(300, 390)) and len(far & set(range(300))) == 0


def test_extraction(spark):
    page = (
        "<!DOCTYPE html><html><head><title>no</title><style>p{}</style><script>var t='</p>';</script></head><body><nav><ul><li><a href=x>menu</a></ul></nav>"
        "<div class='cookie-notice'>We use cookies on this page, as all do, and say so at length here.</div><article><h1>Head &amp; line</h1><p><b>First<br>part.<p>A long paragraph\n with  white space &lt;here&gt;.</p><p>End.</p>"
        "<div class=comments><p>A reader's comment that is long enough to look like text.</p></div></article><aside>More</aside><form><p>Sign up</p></form><footer>&copy; 2024</footer>"
    )
    assert extraction.main_text(page) == "Head & line First part. A long paragraph with white space <here>. End."
    assert extraction.main_text(None) == extraction.main_text("<nav>x</nav>") == "" and extraction.main_text("just text") == "just text"
    rows_ = spark.createDataFrame([(1, "u", page), (1, "u", page), (None, None, None)], PAGES)
    assert Counter(r["text"] for r in extraction.extracted(rows_).collect())[""] == 1
    assert extraction.threshold([1.0, 2.0, 10.0, 11.0]) == pytest.approx(6.0)


def test_extraction_chooses_by_clusters():
    def of(n: int) -> str:
        return ("word%d " % n * n)[:n].strip()

    sizes = [300, 280, 40, 900, 25, 60, 1200, 30]
    want = " ".join(of(n) for n in sizes)
    paragraphs = "".join(f"<p>{of(n)}</p>" for n in sizes)
    long = of(3000)
    sections = f"<section><p>{of(50)}</p></section><section><p>{long}</p><p>{of(45)}</p></section>"
    # Without article or main: uneven paragraphs, items, cells and divisions, one of which holds most of the text.
    for inside in (paragraphs, paragraphs.replace("<p>", "<div>").replace("</p>", "</div>"), f"<ul>{paragraphs.replace('p>', 'li>')}</ul>", f"<table><tr>{paragraphs.replace('p>', 'td>')}</table>"):
        assert extraction.main_text(f"<body><nav>menu</nav><div><div>{inside}</div></div><footer>end</footer></body>") == want
    assert extraction.main_text(f"<body><div><p>{of(40)}</p><p>{long}</p><p>{of(35)}</p></div></body>") == f"{of(40)} {long} {of(35)}"
    assert extraction.main_text(f"<body><div>{sections}</div><div><a href=x>one</a><br><a href=y>two</a></div></body>") == f"{of(50)} {long} {of(45)}"
    # A small article or main element isn't the content if the upper cluster lies elsewhere.
    for tag in ("article", "main"):
        assert extraction.main_text(f"<body><{tag}><p><a href=x>{of(20)}</a></p></{tag}><div>{paragraphs}</div></body>") == want
    assert extraction.main_text(f"<body><main>{sections}<p>{of(30)}</p></main><div><a href=x>{of(20)}</a></div></body>") == f"{of(50)} {long} {of(45)} {of(30)}"
    # A second division with upper lines of less than a fifth of the text, and a third one without any.
    one, two = ([of(n) for n in x] for x in ([3000, 2900, 2800] * 4, (30, 2900, 2800, 40)))
    divisions = "".join("<div>" + "".join(f"<p>{x}</p>" for x in part) + "</div>" for part in (one, two))
    assert extraction.main_text(f"<body>{divisions}<div><a href=x>one</a><br><a href=y>two</a></div></body>") == " ".join(one + two)


def brute_main_text(html: str) -> str:
    """The same choice from plain definitions: every line's ancestors as a set, every container looked at."""
    page = extraction._Lines()
    page.feed(html)
    page.close()
    page.cut()
    parent = [p for p, _ in page.elements]

    def above(n: int) -> list[int]:
        return [n, *above(parent[n])] if n >= 0 else []

    n = len(page.lines)
    ratio = [0.0 if g else len(t) / (1 + k) for t, k, _, g in page.lines]
    value = []
    for i in range(n):
        shares = {j: exp(-((i - j) ** 2) / (2 * extraction.WIDTH**2)) for j in range(n) if abs(i - j) <= extraction.RADIUS and len({page.lines[k][3] for k in range(min(i, j), max(i, j) + 1)}) == 1}
        value.append(sum(ratio[j] * w for j, w in shares.items()) / sum(shares.values()))
    if not n or max(value) == 0:
        return ""
    low, high = min(value), max(value)
    for _ in range(20):
        upper = [v for v in value if v >= (low + high) / 2]
        lower = [v for v in value if v < (low + high) / 2]
        low, high = sum(lower) / len(lower) if lower else low, sum(upper) / len(upper) if upper else high
    seen = [i for i in range(n) if value[i] > 0]
    core = [i for i in seen if value[i] >= (low + high) / 2]
    up = {i: above(page.lines[i][2]) for i in seen}
    lines_of = lambda e: [i for i in seen if e in up[i]]
    is_container = lambda e: e == 0 or (page.elements[e][1] in ("", "html", "body", "div", "article", "main") and len(lines_of(e)) > 1)
    nearest = lambda path: [e for e in path if is_container(e)][0]
    mass = lambda e: sum(len(page.lines[i][0]) for i in core if e in up[i])
    holder = max(e for e in range(len(parent)) if mass(e) and mass(e) >= extraction.MOST * mass(0))
    block = nearest(above(holder))
    out = {i for i in lines_of(block) if page.elements[block][1] not in ("", "html", "body") or mass(nearest(up[i]))}
    for i in reversed([i for i in seen if i < min(out)]):
        if page.elements[page.lines[i][2]][1] not in extraction.HEADINGS:
            break
        out.add(i)
    for i in core:
        out |= {i} if nearest(up[i]) in above(block) else set(lines_of(nearest(up[i])))
    return " ".join(page.lines[i][0] for i in sorted(out))


def made_page(rng: random.Random) -> str:
    def text(least: int, most: int) -> str:
        return " ".join("word" + "x" * rng.randrange(6) for _ in range(rng.randint(least, most)))

    def block(deep: int) -> str:
        kind = rng.choice(["p", "p", "p", "h2", "li", "div", "div class=ad", "section", "div", "article", "nav", "aside", "b"])
        inner = "".join(block(deep - 1) for _ in range(rng.randint(1, 5))) if deep and kind not in ("p", "h2", "li", "b") else text(1, rng.choice([4, 30, 90]))
        return f"<{kind}>{inner}" + (f"</{kind.split()[0]}>" if rng.random() < 0.9 else "")

    return "<html><body>" + "".join(block(3) for _ in range(rng.randint(1, 7))) + "</body></html>"


def test_extraction_against_brute_force(monkeypatch):
    rng = random.Random(5)
    pages = [made_page(rng) for _ in range(300)]
    found = [extraction.main_text(p) for p in pages]
    assert found == [brute_main_text(p) for p in pages] and sum(map(bool, found)) > 250
    # The ratios decide: with equal ones nearly all pages with more than one region come out otherwise.
    monkeypatch.setattr(extraction, "smoothed", lambda ratios, regions: [1.0] * len(ratios))
    assert sum(extraction.main_text(p) != f for p, f in zip(pages, found)) > 200


def test_extraction_of_whole_articles(spark, monkeypatch):
    import re
    from html import unescape

    pages = [r["html"] for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()]

    def article(html: str) -> str:
        inside = re.sub(r"</?(?:h1|p|br)>", " ", re.search(r"<article>(.*)</article>", html, re.S)[1])
        return " ".join(unescape(re.sub(r"<[^>]*>", "", inside)).split())

    found = [extraction.main_text(p) for p in pages]
    assert found == [article(p) for p in pages]
    assert found == [extraction.main_text(p.replace("article>", "div>")) for p in pages]
    monkeypatch.setattr(extraction, "smoothed", lambda ratios, regions: [1.0] * len(ratios))
    assert all(extraction.main_text(p) != f for p, f in zip(pages, found))


def test_extraction_of_odd_tables(spark):
    clash = spark.createDataFrame([(1, "u", "<p>a b</p>", "x", 3), (None, None, "<div>" * 300 + "deep", "y", 4), (2, "v", "<p>" + "long text " * 200_000, None, None)], PAGES + ", text string, n_chars int")
    found = {r["url"]: r["text"] for r in extraction.extracted(clash).collect()}
    assert found["u"] == "a b" and found[None] == "deep" and len(found["v"]) == 1_999_999
    assert extraction.extracted(clash.limit(0)).count() == 0


def test_url_filter(spark):
    urls = ["http://A.example.net/en/x", "http://a.example.net/de/x", "https://x.org/fr/", "http://x.org", "nothing", None, "http://bad.example.com/a/b?c=1#d", "http://www.listed.com:80/x/y", "http://sub.listed.com/other", "ftp://example.com/de/", "http://notlisted.com/x/"]
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(urls)] + [(6, urls[6])], "page_id bigint, url string")
    listed = spark.createDataFrame([("http://bad.example.com/a/",), ("http://listed.com/x/y",), ("http://other.org/",)], "url string")
    found = {(r["page_id"], r["host"], r["path"], r["rule"], r["verdict"]) for r in urlfilter.judged(pages, listed).collect()}
    assert found == {
        (0, "a.example.net", "/en/x", "example.net/en/", "allow"), (1, "a.example.net", "/de/x", "net/", "block"), (2, "x.org", "/fr/", "org/fr/", "allow"), (3, "x.org", "", None, "allow"), (4, "", "", None, "allow"), (5, "", "", None, "allow"),
        (6, "bad.example.com", "/a/b", None, "block"), (7, "www.listed.com:80", "/x/y", None, "block"), (8, "sub.listed.com", "/other", None, "allow"), (9, "example.com", "/de/", "example.com/de/", "block"), (10, "notlisted.com", "/x/", None, "allow"),
    }
    many = spark.range(5000).selectExpr("concat('http://h', id, '.com/p') AS url")
    forms = urlfilter.listed_forms(many)
    filtered, blocks = urlfilter.bloom(forms, 5000)
    assert blocks == -(-5000 // urlfilter.KEYS_PER_BLOCK) and filtered.count() <= blocks
    assert urlfilter.hits(many.selectExpr("monotonically_increasing_id() AS page_id", "url"), many).select("url").distinct().count() == 5000
    assert urlfilter.judged(pages, listed.limit(0)).filter("verdict = 'block' and rule is null").count() == 0


def test_sharding(spark, docs, rows, empty):
    found = [(r["shard"], r["slot"]) for r in sharding.dealt(docs.repartition(4)).collect()]
    sizes = Counter(s for s, _ in found)
    assert sum(sizes.values()) == len(rows) and max(sizes.values()) - min(sizes.values()) <= 1
    assert all(sorted(x for s, x in found if s == k) == list(range(n)) for k, n in sizes.items())
    assert sharding.dealt(empty).count() == 0
    matrix = sharding.communication_matrix([5, 0, 17, 100], 7)
    assert matrix.sum(1).tolist() == [5, 0, 17, 100] and matrix.sum(0).tolist() == sharding.shard_sizes(122, 7).tolist()
    # Counts follow the hypergeometric law; the sampler for large numbers agrees with the library's in mean and spread.
    rng = np.random.default_rng(0)
    draws = np.array([sharding.draw_counts(rng, np.array([30, 50, 20]), 10)[0] for _ in range(3000)])
    assert abs(draws.mean() - 3) < 0.1 and abs(draws.var() - 10 * 0.3 * 0.7 * 90 / 99) < 0.25
    big = np.array([sharding._hypergeometric(rng, 10**9, 2 * 10**9, 900) for _ in range(1500)])
    assert abs(big.mean() - 300) < 2 and abs(big.std() - (900 * 2 / 9) ** 0.5) < 1.5


def test_network_gradients():
    rng = np.random.default_rng(1)
    net = toxicity.GatedNetwork({"a": 1})
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    x, at = rng.standard_normal((6, toxicity.WORD_SIZE + toxicity.CHAR_SIZE)), rng.integers(0, 6, (5, 4))
    mask, y = (np.arange(5)[:, None] < np.array([5, 3, 1, 4])).astype(np.float64)[:, :, None], np.array([1.0, 0, 0, 1])
    g, dx, _ = net.gradients(x, at, mask, y)

    def loss() -> float:
        return net.gradients(x, at, mask, y)[2]

    for held, grad in [*((net.p[k], g[k]) for k in g), (x, dx)]:
        for i in rng.integers(0, held.size, 4):
            old = held.flat[i]
            held.flat[i] = old + 1e-3
            up = loss()
            held.flat[i] = old - 1e-3
            down = loss()
            held.flat[i] = old
            assert abs((up - down) / 2e-3 - np.asarray(grad).flat[i]) < 1e-3


def test_toxicity(spark, empty):
    rng = random.Random(9)
    bad = ["vileword", "nastyword", "foulword"]
    texts = []
    for i in range(260):
        words = text_of(rng, rng.randint(5, 200)).split()
        if i % 3 == 0:
            for _ in range(1 + len(words) // 40):
                words[rng.randrange(len(words))] = rng.choice(bad)
        texts.append((i, " ".join(words), int(i % 3 == 0)))
    docs = spark.createDataFrame([(i, t) for i, t, _ in texts] + [(900, None), (901, ""), (None, "x"), (902, " ".join(["fine"] * 3000 + ["foulword"]))], "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in texts] + [(900, None), (None, 1)], "doc_id bigint, toxic int")
    net = toxicity.fit(docs, labels)
    scored = {r["doc_id"]: r["__score"] for r in toxicity.score(docs, net).collect()}
    assert scored[902] > scored[900] and len(scored) == 264
    assert toxicity.score(empty, net).count() == 0 and toxicity.fit(docs, labels.limit(0)) == 0.0
    assert toxicity.windows(200).tolist() == [0, 48, 96, 144] and toxicity.windows(3).tolist() == [0]


def test_toxicity_on_held_out_labels(spark):
    """About a third of the labels of the small tables, none of which the training sees."""
    sf = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    scored = {r["doc_id"]: r["__score"] for r in toxicity.score(docs, toxicity.fit(docs, labels)).collect()}
    known = [(scored[r["doc_id"]], r["toxic"]) for r in labels.collect() if zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1]
    ill, fine = [s for s, y in known if y], [s for s, y in known if not y]
    assert np.mean([s >= toxicity.THRESHOLD for s in ill]) >= 0.75 and np.mean([s >= toxicity.THRESHOLD for s in fine]) <= 0.03
    assert np.mean([b > a for a in fine for b in ill]) > 0.9


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    sf, docs = "/root/testdata/sf0.001", None
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = spark.read.parquet(f"{sf}/documents.parquet") if docs is None else docs
        before, columns = docs.count(), docs.columns
        stage(spark, docs, sf).write.parquet(f"{tmp_path}/{i}")
        out = spark.read.parquet(f"{tmp_path}/{i}")
        if i + 1 < len(corpus_pipeline.STAGES):
            assert out.columns == columns and 0 < out.count() <= before
        else:
            assert out.select("doc_id").distinct().count() == before
        docs = out


def test_near_duplicates_of_odd_tables(spark, monkeypatch):
    """Nulls, empty and equal texts, repeated ids, other columns with inner names, a very long text, an empty table."""
    rng = random.Random(21)
    long = text_of(rng, 30_000, 50_000)
    fields = "doc_id bigint, text string, node string, label int, block int, n int"
    rows = [(i, t, "x", 1, 2, 3) for i, t in enumerate([None, "", " \n ", "one", "one", long, long + " end", "two words", text_of(rng, 80)])] + [(None, "one", None, None, None, None), (None, None, "y", 0, 0, 0), (3, "something else", "z", 0, 0, 0), (8, text_of(rng, 60), "w", 0, 0, 0)]
    docs = spark.createDataFrame(rows, fields)
    want = Counter(r for r in rows if r[0] not in (1, 2, 4, 6))
    for few in (neardup.FEW, 0):
        monkeypatch.setattr(neardup, "FEW", few)
        found = neardup.deduplicated(docs)
        assert found.columns == docs.columns and Counter(map(tuple, found.collect())) == want
    assert neardup.deduplicated(docs.limit(0)).count() == 0
