"""Queries over saturated triples, and their rewriting over unsaturated ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY, TYPE


def bound(df: DataFrame, s: str | None = None, p: str | None = None, o: str | None = None) -> DataFrame:
    """Triples that have the given terms."""
    for name, value in (("s", s), ("p", p), ("o", o)):
        if value is not None:
            df = df.filter(F.col(name) == value)
    return df


def match(df: DataFrame, patterns: list[tuple[str, str, str]], counts: dict[str, int] | None = None) -> DataFrame:
    """Distinct bindings of a basic graph pattern; terms that begin with ? are variables. Patterns with rarer predicates (counts) are joined first, each with one that shares a variable where there is one."""
    rank = lambda t: (counts or {}).get(t[1], 1 << 62) if not t[1].startswith("?") else 1 << 62
    left, out, names = sorted(patterns, key=rank), None, set()
    while left:
        t = next((x for x in left if out is None or names & {v for v in x if v.startswith("?")}), left[0])
        left.remove(t)
        own = df
        columns: dict[str, str] = {}
        for place, term in zip("spo", t):
            if not term.startswith("?"):
                own = own.filter(F.col(place) == term)
            elif term in columns:
                own = own.filter(F.col(place) == F.col(columns[term]))
            else:
                columns[term] = place
        own = own.select(*[F.col(place).alias(v[1:]) for v, place in columns.items()]).distinct()
        shared = [v[1:] for v in columns if v in names]
        out = own if out is None else out.join(own, shared) if shared else out.crossJoin(own)
        names |= set(columns)
    return out.distinct()


def instances_of(df: DataFrame, cls: str) -> DataFrame:
    return bound(df, p=TYPE, o=cls).select("s").distinct()


def properties_of(df: DataFrame, s: str) -> DataFrame:
    return bound(df, s=s).select("p", "o").distinct()


def rewrite_instances_of(df: DataFrame, cls: str, closed: set[tuple[str, str, str]]) -> DataFrame:
    """Instances of a class in unsaturated triples: by its subclasses, and by properties with one of them for domain or range, subproperties included."""
    classes = {cls} | {s for s, p, o in closed if p == SUBCLASS and o == cls}
    below = lambda props: props | {s for s, p, o in closed if p == SUBPROPERTY and o in props}
    subjects = sorted(below({s for s, p, o in closed if p == DOMAIN and o in classes}))
    objects = sorted(below({s for s, p, o in closed if p == RANGE and o in classes}))
    typed = df.filter((F.col("p") == TYPE) & F.col("o").isin(*sorted(classes))).select("s")
    return typed.union(df.filter(F.col("p").isin(*subjects)).select("s")).union(df.filter(F.col("p").isin(*objects) & (F.col("o_kind") != "lit")).select(F.col("o").alias("s"))).distinct()
