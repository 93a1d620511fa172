"""N-Triples text: reading with malformed lines set aside, writing, and a streaming source.

Terms are kept as they are meant, without brackets or quotes; o_kind tells literals, and o_dtype and o_lang their types and languages.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Fixed values of the line format.
_IRI, _BLANK, _STRING = r"<([^<>\"{}|^`\\\s]*)>", r"(_:[A-Za-z0-9][A-Za-z0-9_.\-]*)", r"\"((?:[^\"\\\n\r]|\\.)*)\""
LINE = rf"^\s*(?:{_IRI}|{_BLANK})\s+{_IRI}\s+(?:{_IRI}|{_BLANK}|{_STRING}(?:\^\^{_IRI}|@([A-Za-z]+(?:-[A-Za-z0-9]+)*))?)\s*\.\s*(?:#.*)?$"
_ESCAPES = {"t": "\t", "b": "\b", "n": "\n", "r": "\r", "f": "\f", '"': '"', "'": "'", "\\": "\\"}
_ESCAPED = re.compile(r"\\(?:u([0-9A-Fa-f]{4})|U([0-9A-Fa-f]{8})|(.))", re.S)


def unescape(text: str) -> str:
    return _ESCAPED.sub(lambda m: chr(int(m[1] or m[2], 16)) if m[1] or m[2] else _ESCAPES.get(m[3], m[3]), text)


@F.pandas_udf(T.StringType())
def nt_unescape(x: pd.Series) -> pd.Series:
    return x.map(lambda t: t if t is None or "\\" not in t else unescape(t))


def _plain(c: Column) -> Column:
    """Only texts with an escape go to Python."""
    return F.when(c.contains("\\"), nt_unescape(c)).otherwise(c)


def nt_escape(c: Column) -> Column:
    for raw, name in (("\\", "\\"), ('"', '"'), ("\n", "n"), ("\r", "r"), ("\t", "t")):
        c = F.replace(c, F.lit(raw), F.lit("\\" + name))
    return c


def parse(lines: DataFrame, column: str = "value") -> DataFrame:
    """s, p, o, o_kind, o_dtype, o_lang, malformed (the line, else null) of lines that aren't blank or comments."""
    line = F.col(column)
    part = lambda i: F.nullif(F.regexp_extract(line, LINE, i), F.lit(""))
    rows = lines.filter(~line.rlike(r"^\s*(#.*)?$"))
    good = line.rlike(LINE)
    literal = good & ~line.rlike(rf"^\s*(?:{_IRI}|{_BLANK})\s+{_IRI}\s+(?:{_IRI}|{_BLANK})\s*\.")
    return rows.select(
        F.when(good, _plain(F.coalesce(part(1), part(2)))).alias("s"), F.when(good, _plain(part(3))).alias("p"),
        F.when(literal, _plain(F.regexp_extract(line, LINE, 6))).when(good, F.coalesce(_plain(part(4)), part(5))).alias("o"),
        F.when(literal, "lit").when(good & part(5).isNotNull(), "bnode").when(good, "iri").alias("o_kind"),
        F.when(good, part(7)).alias("o_dtype"), F.when(good, part(8)).alias("o_lang"), F.when(~good, line).alias("malformed"),
    )


def read(spark: SparkSession, path: str, mode: str = "PERMISSIVE") -> DataFrame:
    """PERMISSIVE keeps malformed lines in their column, DROPMALFORMED leaves them out, FAILFAST fails at one."""
    rows = parse(spark.read.text(path))
    if mode == "DROPMALFORMED":
        return rows.filter("malformed is null").drop("malformed")
    if mode == "FAILFAST":
        return rows.withColumn("s", F.when(F.col("malformed").isNotNull(), F.raise_error(F.concat(F.lit("malformed: "), F.col("malformed")))).otherwise(F.col("s"))).drop("malformed")
    return rows


def read_stream(spark: SparkSession, path: str) -> DataFrame:
    return parse(spark.readStream.text(path)).filter("malformed is null").select("s", "p", "o", "o_kind")


def lines(df: DataFrame) -> DataFrame:
    """value: a line for each triple."""
    node = lambda c: F.when(F.startswith(F.col(c), F.lit("_:")), F.col(c)).otherwise(F.concat(F.lit("<"), F.col(c), F.lit(">")))
    tail = F.lit("")
    if "o_dtype" in df.columns:
        tail = F.when(F.col("o_lang").isNotNull(), F.concat(F.lit("@"), F.col("o_lang"))).when(F.col("o_dtype").isNotNull(), F.concat(F.lit("^^<"), F.col("o_dtype"), F.lit(">"))).otherwise("")
    obj = F.when(F.col("o_kind") == "lit", F.concat(F.lit('"'), nt_escape(F.col("o")), F.lit('"'), tail)).otherwise(node("o"))
    return df.select(F.concat(node("s"), F.lit(" "), node("p"), F.lit(" "), obj, F.lit(" .")).alias("value"))


def write(df: DataFrame, path: str, mode: str = "errorifexists") -> None:
    lines(df).write.mode(mode).text(path)


class _Source:
    """Lines of local or shared text files through the Python data source interface."""

    @staticmethod
    def register(spark: SparkSession) -> None:
        """Makes format("ntriples") known: one partition per file; path is a folder, whose files count as Spark counts them, or a glob, that the executors can open."""
        from glob import glob
        from os.path import isdir

        from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

        pattern, names = re.compile(LINE), ("s", "p", "o", "o_kind")

        class Reader(DataSourceReader):
            def __init__(self, path: str):
                self.path = path

            def partitions(self) -> list[InputPartition]:
                own = self.path.removeprefix("file://")
                files = glob(f"{own}/[!._]*") if isdir(own) else glob(own)
                return [InputPartition(p) for p in sorted(files)]

            def read(self, partition: InputPartition) -> Iterator[tuple]:
                with open(partition.value, encoding="utf-8") as f:
                    for m in filter(None, map(pattern.match, f)):
                        lit = m[6] is not None
                        yield unescape(m[1] or m[2]), unescape(m[3]), unescape(m[6] if lit else m[4] or m[5]), "lit" if lit else "bnode" if m[5] else "iri"

        class NTriples(DataSource):
            @classmethod
            def name(cls) -> str:
                return "ntriples"

            def schema(self) -> str:
                return ", ".join(f"{n} string" for n in names)

            def reader(self, schema) -> Reader:
                return Reader(self.options["path"])

        spark.dataSource.register(NTriples)


register_source = _Source.register
