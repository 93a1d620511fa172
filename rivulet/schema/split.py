"""Schema and instance parts of a batch, and schema triples about the vocabulary itself."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..vocab import LITERAL, RESOURCE, SCHEMA_PREDICATES, SUBPROPERTY, TYPE, is_vocabulary

Rows = list[tuple[str, str, str]]


def split_triples(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Schema triples (s, p, o) and instance triples of df."""
    schema = F.col("p").isin(*SCHEMA_PREDICATES)
    return df.filter(schema).select("s", "p", "o"), df.filter(~schema)


def guard_table(df: DataFrame) -> DataFrame:
    """Schema triples with guard_schema's reason, null where they are fine; for schemas of any size."""
    term = lambda c: F.col(c).startswith("rdf:") | F.col(c).startswith("rdfs:")
    reason = (
        F.when(term("s"), "constrains a vocabulary term")
        .when((F.col("p") == SUBPROPERTY) & term("o") & (F.col("o") != TYPE), "derives vocabulary triples")
        .when(term("o") & ~F.col("o").isin(TYPE, LITERAL, RESOURCE), "derives a vocabulary class")
    )
    return df.select("s", "p", "o", reason.alias("reason"))


def guard_schema(rows: Rows) -> tuple[Rows, list[tuple[str, str, str, str]]]:
    """Schema triples that one ordered pass is complete for, and the others with a reason.

    Properties below rdf:type are fine, since their type triples meet the subclass rule; constraints on vocabulary terms
    or below other vocabulary properties aren't, since what they conclude can change the rules' own premises.
    """
    fine, held = [], []
    for s, p, o in rows:
        if is_vocabulary(s):
            held.append((s, p, o, "constrains a vocabulary term"))
        elif p == SUBPROPERTY and is_vocabulary(o) and o != TYPE:
            held.append((s, p, o, "derives vocabulary triples"))
        elif is_vocabulary(o) and o not in (TYPE, LITERAL, RESOURCE):
            held.append((s, p, o, "derives a vocabulary class"))
        else:
            fine.append((s, p, o))
    return fine, held
