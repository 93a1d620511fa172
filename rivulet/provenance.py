"""Derivations of triples: which rules, with which schema triples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .model import TRIPLE_KEY
from .rules.apply import apply_rule  # noqa: F401  (the rules' order is the same)
from .vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY, TYPE

_STEP = "struct<rule:int,low:string,kind:string,high:string>"


def _step(rule: int, kind: str) -> Column:
    return F.struct(F.lit(rule).alias("rule"), F.col("low").alias("low"), F.lit(kind).alias("kind"), F.col("high").alias("high"))


def derive(df: DataFrame, closed_schema: DataFrame) -> DataFrame:
    """df's triples and all that one ordered pass derives, every derivation with its path: steps of rule and schema triple, from the given triple (s0, p0, o0) on."""
    start = df.select(*TRIPLE_KEY, F.array().cast(f"array<{_STEP}>").alias("path"), F.col("s").alias("s0"), F.col("p").alias("p0"), F.col("o").alias("o0"))
    pairs = lambda kind: F.broadcast(closed_schema.filter(F.col("p") == kind).select(F.col("s").alias("low"), F.col("o").alias("high")))
    carry = ["s0", "p0", "o0"]
    longer = lambda rule, kind: F.concat("path", F.array(_step(rule, kind))).alias("path")
    typed = lambda s: [F.col(s).alias("s"), F.lit(TYPE).alias("p"), F.col("high").alias("o"), F.lit("iri").alias("o_kind")]
    seven = start.unionByName(start.join(pairs(SUBPROPERTY), F.col("p") == F.col("low")).select("s", F.col("high").alias("p"), "o", "o_kind", longer(7, SUBPROPERTY), *carry))
    two = seven.join(pairs(DOMAIN), F.col("p") == F.col("low")).select(*typed("s"), longer(2, DOMAIN), *carry)
    three = seven.filter("o_kind <> 'lit'").join(pairs(RANGE), F.col("p") == F.col("low")).select(*typed("o"), longer(3, RANGE), *carry)
    typing = seven.unionByName(two).unionByName(three)
    nine = typing.filter(F.col("p") == TYPE).join(pairs(SUBCLASS), F.col("o") == F.col("low")).select(*typed("s"), longer(9, SUBCLASS), *carry)
    return typing.unionByName(nine)


def rules_text(path: Column) -> Column:
    return F.array_join(F.transform(path, lambda x: x["rule"].cast("string")), ">")


def shortest(derivations: DataFrame) -> DataFrame:
    """One derivation per triple: the shortest, then the first by its rules and steps."""
    order = Window.partitionBy("s", "p", "o").orderBy(F.size("path"), rules_text(F.col("path")), F.to_json("path"), "s0", "p0", "o0")
    return derivations.withColumn("rank", F.row_number().over(order)).filter("rank = 1").drop("rank")


def explain_triple(derivations: DataFrame, s: str, p: str, o: str) -> DataFrame:
    return derivations.filter((F.col("s") == s) & (F.col("p") == p) & (F.col("o") == o))


def tree(path: Column) -> Column:
    """A path as text: each step's rule with its schema premise, innermost first."""
    return F.array_join(F.transform(path, lambda x: F.concat(F.lit("rule "), x["rule"].cast("string"), F.lit(": "), x["low"], F.lit(" "), x["kind"], F.lit(" "), x["high"])), "; ")


def normalize(path: list[tuple[int, str, str, str]]) -> list[tuple[int, str, str, str]]:
    """A path with neighbouring steps of rule 9 (or 7) put together: the closed schema has the pair from the first's low to the last's high."""
    out: list[tuple[int, str, str, str]] = []
    for rule, low, kind, high in path:
        if out and rule in (7, 9) and out[-1][0] == rule and out[-1][3] == low:
            out[-1] = (rule, out[-1][1], kind, high)
        else:
            out.append((rule, low, kind, high))
    return out


def check_derivations(derivations: DataFrame, closed_schema: set[tuple[str, str, str]]) -> DataFrame:
    """valid: whether each path, applied to its given triple, yields the triple, with schema triples that hold and rules in the order 7, 2 or 3, 9."""
    import pandas as pd

    stage = {7: 0, 2: 1, 3: 1, 9: 2}

    def run(parts):
        for part in parts:
            ok = []
            for s, p, o, path, s0, p0, o0 in part[["s", "p", "o", "path", "s0", "p0", "o0"]].itertuples(index=False):
                now, good, last = (s0, p0, o0), True, -1
                for x in path:
                    rule, low, kind, high = (x[k] for k in ("rule", "low", "kind", "high"))
                    good &= (low, kind, high) in closed_schema and stage[rule] > last and low == (now[2] if rule == 9 else now[1])
                    last = stage[rule]
                    now = (now[0], high, now[2]) if rule == 7 else (now[2] if rule == 3 else now[0], TYPE, high)
                ok.append(good and now == (s, p, o))
            yield pd.DataFrame({"s": part["s"], "p": part["p"], "o": part["o"], "valid": ok})

    return derivations.mapInPandas(run, "s string, p string, o string, valid boolean")
