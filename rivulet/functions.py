"""Functions for SQL and grouped use; none is on the way of a saturation."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.IntegerType())
def longest_chain(low: pd.Series, high: pd.Series) -> int:
    """Edges of the longest path in a group's pairs; cycles end it."""
    after: dict[str, list[str]] = {}
    for x, y in zip(low, high):
        after.setdefault(x, []).append(y)

    def depth(x: str, seen: frozenset) -> int:
        return max((1 + depth(y, seen | {y}) for y in after.get(x, []) if y not in seen), default=0)

    return max((depth(x, frozenset((x,))) for x in after), default=0)


@F.udtf(returnType=T.StructType([T.StructField("ancestor", T.StringType())]))
class Ancestors:
    """Rows of the classes above one, from the schema's subclass pairs as JSON."""

    def eval(self, class_name: str, edges_json: str):
        import json

        after: dict[str, list[str]] = {}
        for x, y in json.loads(edges_json):
            after.setdefault(x, []).append(y)
        seen, todo = set(), list(after.get(class_name, []))
        while todo:
            y = todo.pop()
            if y not in seen:
                seen.add(y)
                todo += after.get(y, [])
        for y in sorted(seen):
            yield (y,)


def register(spark: SparkSession) -> None:
    spark.udtf.register("ancestors", Ancestors)
