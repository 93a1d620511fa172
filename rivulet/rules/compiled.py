"""One-hop saturation: a closed schema folded into what a single triple entails by its key.

With the schema closed, every derivation is at most one step of rule 7, one of 2 or 3 and one of 9. So a property's super-properties, the classes of its
subjects and those of its objects, superclasses included, are known beforehand, and so are a class's superclasses. A join by the
index key gives all consequences of a triple.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import TRIPLE_KEY, key_of, kind_of, local
from ..vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY, TYPE
from .apply import distinct_triples

Rows = set[tuple[str, str, str]]


@dataclass
class ConsequenceTable:
    """kind, key, supers, subjects, objects; retyped: whether some property is below rdf:type."""

    rows: list[tuple]
    retyped: bool

    def df(self, spark: SparkSession) -> DataFrame:
        return local(spark, self.rows, "c_kind string, c_key string, supers array<string>, subjects array<string>, objects array<string>")


def compile_schema(closed: Rows, chained: bool = True) -> ConsequenceTable:
    """Folds a closed schema; without `chained` each schema triple stands for its own rule alone."""
    up: dict[str, dict[str, set[str]]] = {k: defaultdict(set) for k in (SUBPROPERTY, DOMAIN, RANGE, SUBCLASS)}
    for s, p, o in closed:
        up[p][s].add(o)
    supers, classes = up[SUBPROPERTY], up[SUBCLASS]

    def ends(kind: str, p: str) -> list[str]:
        own = set(up[kind].get(p, ()))
        if chained:
            for q in supers.get(p, ()):
                own |= up[kind].get(q, set())
            for c in list(own):
                own |= classes.get(c, set())
        return sorted(own)

    properties = set(supers) | set(up[DOMAIN]) | set(up[RANGE])
    rows = [("p", p, sorted(supers.get(p, ())), ends(DOMAIN, p), ends(RANGE, p)) for p in sorted(properties)]
    rows += [("o", c, [], sorted(classes[c]), []) for c in sorted(classes)]
    return ConsequenceTable(rows, any(TYPE in v for v in supers.values()))


def consequences(df: DataFrame, table: ConsequenceTable, keep: bool, literal_subjects: str = "skip", join: str = "broadcast", origin: bool = False) -> DataFrame:
    """What df's triples entail, and with `keep` the triples themselves; repeats stay. With `origin`, that column passes, E for what is entailed."""
    spark = df.sparkSession
    df = df.select(*TRIPLE_KEY, *["origin"] * origin)
    if not table.rows:
        return df if keep else df.limit(0)
    side = table.df(spark)
    side = F.broadcast(side) if join == "broadcast" else side.hint("shuffle_hash")
    met = df.join(side, (kind_of() == F.col("c_kind")) & (key_of() == F.col("c_key")), "left" if keep else "inner")
    entailed = F.lit("E")
    make = lambda s, p, o, k, by=entailed: F.struct(s.alias("s"), p.alias("p"), o.alias("o"), k.alias("o_kind"), *[by.alias("origin")] * origin)
    iri, type_ = F.lit("iri"), F.lit(TYPE)
    as_list = lambda c: F.coalesce(F.col(c), F.array().cast("array<string>"))
    objects = as_list("objects") if literal_subjects == "generalized" else F.when(F.col("o_kind") != "lit", as_list("objects")).otherwise(F.array().cast("array<string>"))
    parts = [
        F.transform(as_list("supers"), lambda q: make(F.col("s"), q, F.col("o"), F.col("o_kind"))),
        F.transform(as_list("subjects"), lambda c: make(F.col("s"), type_, c, iri)),
        F.transform(objects, lambda c: make(F.col("o"), type_, c, iri)),
    ]
    if keep:
        parts.insert(0, F.array(make(F.col("s"), F.col("p"), F.col("o"), F.col("o_kind"), F.col("origin") if origin else entailed)))
    out = met.select(F.explode(F.concat(*parts)).alias("t")).select("t.*")
    if table.retyped:
        # Type triples that rule 7 made name their class in the data: the subclass rule reads them once more.
        classes = ConsequenceTable([r for r in table.rows if r[0] == "o"], False)
        made = met.filter(F.array_contains(as_list("supers"), TYPE)).select("s", F.lit(TYPE).alias("p"), "o", "o_kind", *[entailed.alias("origin")] * origin)
        out = out.unionByName(consequences(made, classes, False, literal_subjects, join, origin))
    return out


def saturated(df: DataFrame, table: ConsequenceTable, literal_subjects: str = "skip", join: str = "broadcast", origin: bool = False) -> DataFrame:
    """df and all it entails, each triple once; with `origin`, R if it is received in any of its rows.

    Repeats go before the schema multiplies rows: a node and a key of which it is subject, object or type are counted once, whatever the triples that
    pair them, and only then become the key's classes. So what is shuffled is about as large as the input, not as what it entails.
    """
    if table.retyped or not table.rows:
        made = consequences(df, table, True, literal_subjects, join, origin)
        return made.groupBy(*TRIPLE_KEY).agg(F.max("origin").alias("origin")) if origin else distinct_triples(made)
    spark = df.sparkSession
    df = df.select(*TRIPLE_KEY, (F.col("origin") if origin else F.lit("R")).alias("origin"))
    none, is_type = F.array().cast("array<string>"), F.col("p") == TYPE

    def side(kind: str) -> DataFrame:
        rows = table.df(spark).filter(F.col("c_kind") == kind).select("c_key", "supers", "subjects", "objects")
        return F.broadcast(rows) if join == "broadcast" else rows.hint("shuffle_hash")

    # Triples that aren't of rdf:type, and those by super-properties.
    met = df.filter(~is_type).join(side("p"), F.col("p") == F.col("c_key"), "left")
    named = F.concat(F.array(F.struct(F.col("p").alias("p"), F.col("origin").alias("origin"))), F.transform(F.coalesce("supers", none), lambda q: F.struct(q.alias("p"), F.lit("E").alias("origin"))))
    edges = met.select("s", "o", "o_kind", F.explode(named).alias("t")).groupBy("s", F.col("t.p").alias("p"), "o", "o_kind").agg(F.max("t.origin").alias("origin"))

    # Pairs of a node and a key, with the part that the node has in the key's triples.
    pair = lambda node, slot: F.struct(F.col(node).alias("node"), F.lit(slot).alias("slot"))
    as_object = (F.size(F.coalesce("objects", none)) > 0) & ((F.col("o_kind") != "lit") | F.lit(literal_subjects == "generalized"))
    ends = F.array_compact(F.array(F.when(F.size(F.coalesce("subjects", none)) > 0, pair("s", "subject")), F.when(as_object, pair("o", "object"))))
    pairs = met.select(F.col("p").alias("key"), F.explode(ends).alias("x")).select("x.node", "x.slot", "key").distinct()
    by_part = F.when(F.col("slot") == "subject", F.col("subjects")).otherwise(F.col("objects"))
    entailed = pairs.join(side("p"), F.col("key") == F.col("c_key")).select("node", F.explode(by_part).alias("o"), F.lit("iri").alias("o_kind"), F.lit("E").alias("origin"))

    types = df.filter(is_type).join(side("o"), F.col("o") == F.col("c_key"), "left")
    classes = F.concat(F.array(F.struct(F.col("o").alias("o"), F.col("o_kind").alias("o_kind"), F.col("origin").alias("origin"))), F.transform(F.coalesce("subjects", none), lambda c: F.struct(c.alias("o"), F.lit("iri").alias("o_kind"), F.lit("E").alias("origin"))))
    typed = entailed.unionByName(types.select(F.col("s").alias("node"), F.explode(classes).alias("t")).select("node", "t.*"))
    typed = typed.groupBy("node", "o", "o_kind").agg(F.max("origin").alias("origin")).select(F.col("node").alias("s"), F.lit(TYPE).alias("p"), "o", "o_kind", "origin")
    return edges.select(*TRIPLE_KEY, "origin").unionByName(typed).select(*TRIPLE_KEY, *["origin"] * origin)


def saturate_compiled(df: DataFrame, table: ConsequenceTable, literal_subjects: str = "skip", join: str = "broadcast") -> DataFrame:
    """df and all it entails, as a set."""
    return saturated(df, table, literal_subjects, join)
