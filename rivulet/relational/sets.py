"""Set operations on tables of triples."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import TRIPLE_KEY, local


def union_all(*dfs: DataFrame) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), dfs)


def union_set(*dfs: DataFrame) -> DataFrame:
    return union_all(*dfs).dropDuplicates()


def intersect_schema(received: DataFrame, known: DataFrame) -> DataFrame:
    """Schema triples that are announced again."""
    return received.select("s", "p", "o").intersect(known.select("s", "p", "o"))


def except_schema(received: DataFrame, known: DataFrame) -> DataFrame:
    return received.select("s", "p", "o").subtract(known.select("s", "p", "o"))


def except_all(one: DataFrame, two: DataFrame) -> DataFrame:
    return one.exceptAll(two)


def coverage(parts: DataFrame) -> DataFrame:
    """a, b, n: of every two parts of a schema (part, s, p, o) how many terms they share. Terms meet by join; only the labels, at most one per batch, are crossed."""
    terms = parts.select("part", F.explode(F.array("s", "o")).alias("term")).distinct()
    label = lambda name: parts.select(F.col("part").alias(name)).distinct()
    side = lambda name: terms.select(F.col("part").alias(name), "term")
    shared = side("a").join(side("b"), "term").groupBy("a", "b").agg(F.count("*").alias("n"))
    return label("a").crossJoin(label("b")).join(shared, ["a", "b"], "left").select("a", "b", F.coalesce("n", F.lit(0).cast("long")).alias("n"))


#: Parts into which subjects are dealt where two sets of triples are compared.
PARTS = 4096


def _part() -> Column:
    return F.pmod(F.xxhash64("s"), F.lit(PARTS))


def unlike_parts(one: DataFrame, two: DataFrame) -> tuple[int, list[int]]:
    """How many triples are in the parts that both sets have alike, and the other parts.

    Parts are compared by their number of triples and the sums of two 64-bit hashes of them, 128 bits together, so no triple is shuffled. Only the parts that differ are left to be joined triple by triple.
    """
    hashes = [F.xxhash64("s", "p", "o", "o_kind"), F.xxhash64("o_kind", F.lit(1), "o", "p", "s")]
    side = lambda df, sign: df.select(_part().alias("part"), F.lit(sign).cast("long").alias("sign"), *[h.alias(f"h{i}") for i, h in enumerate(hashes)])
    # Halves of the hashes are added apart, so that no sum overflows.
    halves = [f"sign * {half}" for i in range(2) for half in (f"(h{i} & 4294967295)", f"shiftrightunsigned(h{i}, 32)")]
    found = side(one, 1).unionByName(side(two, -1)).groupBy("part").agg(F.sum("sign").alias("n"), F.count(F.when(F.col("sign") > 0, 1)).alias("n_one"), *[F.sum(F.expr(h)).alias(f"d{i}") for i, h in enumerate(halves)])
    same, other = 0, []
    for part, n, n_one, *d in found.collect():
        if n or any(d):
            other.append(part)
        else:
            same += n_one
    return same, other


def _left(one: DataFrame, two: DataFrame, parts: list[int]) -> tuple[DataFrame, DataFrame]:
    """Both sets' triples in some parts."""
    listed = local(one.sparkSession, [(p,) for p in sorted(parts)], "part bigint")
    own = lambda df: df.select(*TRIPLE_KEY).withColumn("part", _part()).join(F.broadcast(listed), "part", "left_semi").select(*TRIPLE_KEY)
    return own(one), own(two)


def full_diff(one: DataFrame, two: DataFrame) -> DataFrame:
    """status (both, left, right), n: triples of two sets by where they are."""
    same, parts = unlike_parts(one, two)
    alike = local(one.sparkSession, [("both", same)] if same else [], "status string, n bigint")
    if not parts:
        return alike
    one, two = _left(one, two, parts)
    a, b = one.withColumn("a", F.lit(1)), two.withColumn("b", F.lit(1))
    status = F.when(F.col("b").isNull(), "left").when(F.col("a").isNull(), "right").otherwise("both")
    own = a.join(b, TRIPLE_KEY, "full").groupBy(status.alias("status")).agg(F.count("*").alias("n"))
    return own.unionByName(alike).groupBy("status").agg(F.sum("n").alias("n"))


def missing_extra(found: DataFrame, expected: DataFrame) -> DataFrame:
    """missing, extra: expected triples that weren't found, and found ones that weren't expected."""
    _, parts = unlike_parts(found, expected)
    if not parts:
        return local(found.sparkSession, [(0, 0)], "missing bigint, extra bigint")
    found, expected = _left(found, expected, parts)
    count = lambda x, y, name: x.join(y, TRIPLE_KEY, "left_anti").agg(F.count("*").alias(name))
    return count(expected, found, "missing").crossJoin(count(found, expected, "extra"))
