"""Closure of schema triples under the transitive rules.

A schema is small next to the data, so its closure is found on the driver as long as it has at most DRIVER_ROWS rows; the number is
checked before anything is collected. Beyond it, path doubling joins on the cluster do the same.
"""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import local
from ..places import fresh
from ..vocab import DOMAIN, RANGE, SCHEMA_PREDICATES, SUBCLASS, SUBPROPERTY

DRIVER_ROWS = 200_000
Rows = set[tuple[str, str, str]]


def reach(pairs: set[tuple[str, str]]) -> set[tuple[str, str]]:
    """Transitive closure; (x, x) only where x lies on a cycle."""
    after = defaultdict(set)
    for x, y in pairs:
        after[x].add(y)
    out = set()
    for x in list(after):
        seen, todo = set(), list(after[x])
        while todo:
            y = todo.pop()
            if y not in seen:
                seen.add(y)
                todo.extend(after.get(y, ()))
        out |= {(x, y) for y in seen}
    return out


def closed(rows: Rows, mode: str = "strict") -> Rows:
    """The closure: subproperties and subclasses transitively; extended: domains and ranges inherited by subproperties too."""
    out = set(rows)
    for p in (SUBPROPERTY, SUBCLASS):
        out |= {(x, p, y) for x, y in reach({(s, o) for s, q, o in rows if q == p})}
    if mode == "extended":
        ends = defaultdict(set)
        for s, p, o in rows:
            if p in (DOMAIN, RANGE):
                ends[s].add((p, o))
        out |= {(s, p, c) for s, q, o in out if q == SUBPROPERTY for p, c in ends.get(o, ())}
    return out


def through(pairs: set[tuple[str, str]], edges: set[tuple[str, str]], most: int | None = None) -> set[tuple[str, str]] | None:
    """Pairs that edges add to a transitive closure: each edge joins what reaches its beginning with what its end reaches. None if they are more than `most`."""
    above, below, made = defaultdict(set), defaultdict(set), set()
    for x, y in pairs:
        above[x].add(y)
        below[y].add(x)
    for x, y in edges:
        if y in above[x]:
            continue
        highs = {y} | above[y]
        for a in {x} | below[x]:
            new = highs - above[a]
            above[a] |= new
            for b in new:
                below[b].add(a)
            made |= {(a, b) for b in new}
            if most is not None and len(made) > most:
                return None
    return made


def added(known: Rows, received: Rows, mode: str = "strict", most: int | None = None) -> Rows | None:
    """What the closure of closed known triples and received ones has beyond the known, by way of the received ones only. None if that makes more than `most` triples in all."""
    fresh_rows = received - known
    room = None if most is None else most - len(known)
    out = set(fresh_rows)
    for p in (SUBPROPERTY, SUBCLASS):
        edges = {(s, o) for s, q, o in fresh_rows if q == p}
        made = through({(s, o) for s, q, o in known if q == p}, edges, room) if edges else set()
        if made is None:
            return None
        out |= {(x, p, y) for x, y in made}
    if mode == "extended":
        every = known | out
        ends, below = defaultdict(set), defaultdict(set)
        for s, p, o in every:
            if p in (DOMAIN, RANGE):
                ends[s].add((p, o))
            elif p == SUBPROPERTY:
                below[o].add(s)
        by_pairs = {(s, p, c) for s, q, o in out if q == SUBPROPERTY for p, c in ends.get(o, ())}
        by_ends = {(low, p, c) for s, p, c in out if p in (DOMAIN, RANGE) for low in below.get(s, ())}
        out |= by_pairs | by_ends
    out -= known
    return None if room is not None and len(out) > room else out


def bounded_rows(schema_df: DataFrame, most: int = DRIVER_ROWS) -> Rows | None:
    """The distinct rows, or None if there are more than `most`."""
    found = schema_df.select("s", "p", "o").distinct().limit(most + 1).collect()
    return None if len(found) > most else {tuple(r) for r in found}


def close_schema(schema_df: DataFrame, mode: str = "strict", where: str = "auto") -> DataFrame:
    """Closure of a schema table (s, p, o) on the driver, the cluster, or where its size says (auto)."""
    schema_df = schema_df.filter(F.col("p").isin(*SCHEMA_PREDICATES))
    if where != "cluster":
        rows = bounded_rows(schema_df)
        if rows is not None:
            return local(schema_df.sparkSession, sorted(closed(rows, mode)), "s string, p string, o string")
        if where == "driver":
            raise ValueError(f"the schema has more than {DRIVER_ROWS} triples")
    out = schema_df.select("s", "p", "o").distinct()
    for p in (SUBPROPERTY, SUBCLASS):
        out = out.unionByName(close_relation(schema_df, p, "cluster")).distinct()
    if mode == "extended":
        sub = out.filter(F.col("p") == SUBPROPERTY).select(F.col("s").alias("sub"), F.col("o").alias("super"))
        ends = out.filter(F.col("p").isin(DOMAIN, RANGE))
        out = out.unionByName(sub.join(ends, sub["super"] == ends["s"]).select(F.col("sub").alias("s"), "p", "o")).distinct()
    return out


def _written(df: DataFrame) -> DataFrame:
    path = fresh(df.sparkSession, "closure")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def close_relation(schema_df: DataFrame, predicate: str, where: str = "driver") -> DataFrame:
    """One transitive rule alone: s, p, o of the closure of the predicate's pairs."""
    own = schema_df.filter(F.col("p") == predicate).select("s", "p", "o").distinct()
    if where == "driver" and (rows := bounded_rows(own)) is not None:
        return local(schema_df.sparkSession, [(x, predicate, y) for x, y in sorted(reach({(s, o) for s, _, o in rows}))], "s string, p string, o string")
    pairs, before = _written(own.select(F.col("s").alias("x"), F.col("o").alias("y"))), -1
    while (now := pairs.count()) != before:
        # Paths double in length each round.
        a, b = pairs.alias("a"), pairs.alias("b")
        longer = a.join(b, F.col("a.y") == F.col("b.x")).select("a.x", "b.y")
        pairs, before = _written(pairs.unionByName(longer).distinct()), now
    return pairs.select(F.col("x").alias("s"), F.lit(predicate).alias("p"), F.col("y").alias("o"))


def close_schema_sql(spark: SparkSession, view: str, max_depth: int = 20) -> DataFrame:
    """Strict closure of a view (s, p, o) as a recursive query; the depth bound ends it on cycles."""
    return spark.sql(f"""
        WITH RECURSIVE up(s, p, o, d) AS (
            SELECT s, p, o, 1 FROM {view} WHERE p IN ('{SUBCLASS}', '{SUBPROPERTY}')
            UNION ALL
            SELECT up.s, up.p, e.o, up.d + 1 FROM up JOIN {view} e ON up.o = e.s AND up.p = e.p WHERE up.d < {max_depth})
        SELECT DISTINCT s, p, o FROM up UNION SELECT s, p, o FROM {view}""")
