"""Saturation of stars: all triples that a table's row gives about one subject, kept together until they are written.

A row's edges and their super-properties can repeat only within the row, or where another row has the same subject. Such subjects are found by 64-bit
hashes, and only their rows are shuffled; the edges of all others stay where they are read. A node's classes are shuffled as bits, one row
for each star and for each node and task that refers to it. So what is shuffled follows the number of rows, not that of the triples they entail.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import TRIPLE_KEY, local
from ..vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY, TYPE
from .compiled import compile_schema, saturated

#: Classes up to which a node's classes are bits of the plan itself (beyond, triples are saturated one by one), bits of a word, and repeated subjects up to which a list of hashes is broadcast.
MOST_CLASSES, WORD, LISTED_SUBJECTS = 400, 63, 1_000_000
Rows = set[tuple[str, str, str]]


@dataclass
class Star:
    """Rows of a table, the subject that each row is about, and predicate, object and kind of its triples; a null object gives none."""

    df: DataFrame
    subject: Column
    parts: list[tuple[str, Column, str]]

    def triples(self) -> DataFrame:
        made = F.array(*[F.struct(F.lit(p).alias("p"), o.alias("o"), F.lit(k).alias("o_kind")) for p, o, k in self.parts])
        return self.df.select(self.subject.alias("s"), F.explode(made).alias("t")).select("s", "t.*").filter("o is not null").select(*TRIPLE_KEY)


def _union(dfs: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, dfs)


class _Bits:
    """Classes as bits of as many words as they need."""

    def __init__(self, classes: set[str]):
        self.classes = sorted(classes)
        self.at = {c: divmod(i, WORD) for i, c in enumerate(self.classes)}
        self.n = -(-len(self.classes) // WORD)
        self.names = [f"m{j}" for j in range(self.n)]

    def words(self, classes: set[str]) -> list[int]:
        out = [0] * self.n
        for c in classes:
            word, bit = self.at[c]
            out[word] |= 1 << bit
        return out

    def has(self, c: str) -> Column:
        word, bit = self.at[c]
        return F.col(self.names[word]).bitwiseAND(F.lit(1 << bit)) != 0


def saturate_stars(stars: list[Star], closed_schema: Rows, staged: bool = False, literal_subjects: str = "skip") -> DataFrame:
    """All triples of the stars and what a closed schema entails, as a set.

    Rule 7 runs on the rows' own predicates, rules 2 and 3 on what it gave. Rule 9 is folded into the classes that a row gives its nodes or, with `staged`,
    runs last, on each node's distinct classes.
    """
    up: dict[str, dict[str, set[str]]] = {k: defaultdict(set) for k in (SUBPROPERTY, DOMAIN, RANGE, SUBCLASS)}
    for s, p, o in closed_schema:
        up[p][s].add(o)
    above = up[SUBCLASS]
    bits = _Bits({c for k in (DOMAIN, RANGE) for own in up[k].values() for c in own} | set(above) | {c for own in above.values() for c in own})
    table = compile_schema(closed_schema)
    odd = any(p == TYPE and kind != "iri" for x in stars for p, _, kind in x.parts)
    if odd or table.retyped or not 0 < len(bits.classes) <= MOST_CLASSES:
        return saturated(_union([x.triples() for x in stars]), table, literal_subjects)

    def with_supers(classes: set[str]) -> set[str]:
        return set(classes) if staged else set(classes).union(*(above.get(c, ()) for c in classes))

    def ends(kind: str, p: str) -> list[int]:
        return bits.words(with_supers(set().union(*(up[kind].get(q, ()) for q in {p, *up[SUBPROPERTY].get(p, ())}))))

    of_class = [F.create_map(*[F.lit(x) for c in bits.classes for x in (c, bits.words(with_supers({c}))[j])]) for j in range(bits.n)]
    either = lambda words: reduce(lambda a, b: a.bitwiseOR(b), words)

    def own_words(x: Star) -> list[Column]:
        """The classes that a row gives its subject."""
        out = []
        for j in range(bits.n):
            words = [F.lit(0).cast("long")]
            for p, o, kind in x.parts:
                if p == TYPE:
                    words.append(F.coalesce(F.element_at(of_class[j], o), F.lit(0)).cast("long"))
                elif ends(DOMAIN, p)[j]:
                    words.append(F.when(o.isNotNull(), F.lit(ends(DOMAIN, p)[j])).otherwise(0).cast("long"))
            out.append(either(words).alias(bits.names[j]))
        return out

    def edges(x: Star) -> DataFrame:
        """s, h and, as t, lists of the row's triples and of those with super-properties, without types that are among its subject's classes."""
        shown = lambda p, o: F.when(F.element_at(of_class[0], o).isNull(), o) if p == TYPE else o
        item = lambda p, o, kind: F.struct(p.alias("p"), o.alias("o"), F.lit(kind).alias("o_kind"))
        named = [(p, o, kind, sorted({p, *up[SUBPROPERTY].get(p, ())})) for p, o, kind in x.parts]
        own = x.df.select(x.subject.alias("s"), F.xxhash64(x.subject).alias("h"), F.array(*[item(F.lit(p), shown(p, o), kind) for p, o, kind, _ in named]).alias("t"))
        if len({q for *_, qs in named for q in qs}) < sum(len(qs) for *_, qs in named):
            # Two parts with one predicate can give a triple twice.
            whole = F.array(*[item(F.lit(q), shown(p, o), kind) for p, o, kind, qs in named for q in qs])
            return x.df.select(x.subject.alias("s"), F.xxhash64(x.subject).alias("h"), F.array_distinct(whole).alias("t"))
        if all(len(qs) == 1 for *_, qs in named):
            return own
        names = F.create_map(*[y for p, _, _, qs in named for y in (F.lit(p), F.array(*map(F.lit, qs)))])
        each = own.select("s", "h", F.explode("t").alias("x")).filter("x.o is not null")
        return each.select("s", "h", F.transform(F.element_at(names, F.col("x.p")), lambda q: F.struct(q.alias("p"), F.col("x.o").alias("o"), F.col("x.o_kind").alias("o_kind"))).alias("t"))

    # Classes of the rows' subjects and of the nodes that they refer to.
    own = _union([x.df.select(x.subject.alias("node"), *own_words(x)) for x in stars])
    found = own.filter(" or ".join(f"{m} <> 0" for m in bits.names))
    refs = []
    for x in stars:
        pairs = [F.struct(o.alias("node"), *[F.lit(w).cast("long").alias(m) for w, m in zip(ends(RANGE, p), bits.names)]) for p, o, kind in x.parts if p != TYPE and any(ends(RANGE, p)) and (kind != "lit" or literal_subjects == "generalized")]
        if pairs:
            refs.append(x.df.select(F.explode(F.array(*pairs)).alias("x")).select("x.*").filter("node is not null"))
    merged = [F.bit_or(m).alias(m) for m in bits.names]
    if refs:
        found = found.unionByName(_union(refs).groupBy("node").agg(*merged))
    nodes = found.repartition("node").groupBy("node").agg(*merged)
    if staged:
        nodes = nodes.select("node", *[either([F.col(m), *[F.when(bits.has(c), F.lit(bits.words(above[c])[j])).otherwise(0).cast("long") for c in sorted(above) if bits.words(above[c])[j]]]).alias(m) for j, m in enumerate(bits.names)])
    # All classes for each node, then those whose bit is set: a loop over a constant, which compiles to little code.
    word = reduce(lambda a, j: a.when(F.col("c.word") == j, F.col(bits.names[j])), range(1, bits.n), F.when(F.col("c.word") == 0, F.col(bits.names[0])))
    every = F.array(*[F.struct(F.lit(c).alias("o"), F.lit(w).alias("word"), F.lit(1 << b).cast("long").alias("bit")) for c, (w, b) in bits.at.items()])
    named = nodes.select("node", *bits.names, F.explode(every).alias("c")).filter(word.bitwiseAND(F.col("c.bit")) != 0)
    types = named.select(F.col("node").alias("s"), F.lit(TYPE).alias("p"), F.col("c.o").alias("o"), F.lit("iri").alias("o_kind"))

    # Edges, by whether their subject is met in more than one row.
    met = _union([x.df.select(F.xxhash64(x.subject).alias("h")) for x in stars]).repartition("h").groupBy("h").agg(F.count("*").alias("n")).filter("n > 1").select("h")
    repeated = [r[0] for r in met.limit(LISTED_SUBJECTS + 1).collect()]
    rows = [edges(x) for x in stars]
    as_triples = lambda df: df.select("s", F.explode("t").alias("t")).select("s", "t.*").filter("o is not null").select(*TRIPLE_KEY)
    if not repeated:
        return _union([types, *map(as_triples, rows)])
    if len(repeated) > LISTED_SUBJECTS:
        return types.unionByName(_union([as_triples(r) for r in rows]).dropDuplicates(TRIPLE_KEY))
    listed = F.broadcast(local(types.sparkSession, [(h,) for h in repeated], "h bigint"))
    alone = [as_triples(r.join(listed, "h", "left_anti")) for r in rows]
    shared = _union([as_triples(r.join(listed, "h", "left_semi")) for r in rows]).dropDuplicates(TRIPLE_KEY)
    return _union([types, *alone, shared])


def raw_classes(stars: list[Star]) -> list[str]:
    """The distinct classes that rows name, up to one more than MOST_CLASSES."""
    typed = [x.df.select(o.alias("c")).filter("c is not null").distinct() for x in stars for p, o, _ in x.parts if p == TYPE]
    return [r[0] for r in _union(typed).distinct().limit(MOST_CLASSES + 1).collect()] if typed else []


def classes_and_rows(stars: list[Star]) -> tuple[list[set[str]], int]:
    """The classes that each star's rows name, and a number that all rows don't exceed; both are whole only if the classes are no more than MOST_CLASSES."""
    parts = [(i, o, x.df) for i, x in enumerate(stars) for o in [o for p, o, _ in x.parts if p == TYPE] or [F.lit(None).cast("string")]]
    if not parts:
        return [], 0
    each = _union([df.select(F.lit(i).alias("i"), o.alias("c")) for i, o, df in parts]).groupBy("i", "c").agg(F.count("*").alias("n"))
    found = each.limit((MOST_CLASSES + 2) * len(stars)).collect()
    return [{r["c"] for r in found if r["i"] == i and r["c"] is not None} for i in range(len(stars))], sum(r["n"] for r in found)
