"""Streams of triples into a saturator, and streaming reports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..model import TRIPLE
from .engine import IncrementalSaturator

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def start(source: DataFrame, saturator: IncrementalSaturator, checkpoint: str, trigger: dict | None = None) -> StreamingQuery:
    """Saturates every micro-batch of a stream of triples. The batch id is the stream's, so a batch that runs again after a failure replaces what it wrote."""
    never_drop_schema(source)
    # Micro-batch n of the stream follows batch 0, an initial chunk, if the saturator has one.
    step = lambda df, n: saturator.process_batch(df, n + 1)
    return source.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def never_drop_schema(source: DataFrame) -> None:
    """Refuses a stream with a watermark: late triples that it drops would be missing from the saturation for ever. Reports may have one."""
    if "EventTimeWatermark" in source._jdf.queryExecution().logical().toString():
        raise ValueError("a stream to saturate must not have a watermark")


def triples_stream(spark: SparkSession, path: str, max_files: int = 1) -> DataFrame:
    """Parquet files of triples, instance and schema triples mixed, as a stream of max_files files a batch."""
    return spark.readStream.schema(TRIPLE).option("maxFilesPerTrigger", max_files).parquet(path)


def events_stream(spark: SparkSession, path: str, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", max_files).parquet(path)


def windowed_counts(events: DataFrame, kind: str = "tumbling", late: str = "1 hour") -> DataFrame:
    """Type triples that the events' classes entail per window: a day, a day every six hours, or a user's sessions with gaps of two hours. For reports only: a watermark drops late rows, which saturation must not."""
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    own = F.count("*").alias("n")
    if kind == "session":
        return events.groupBy(F.session_window("ts", "2 hours"), "user_id").agg(own)
    return events.groupBy(F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "1 day", "6 hours")).agg(own)


def dedup_stream(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Rows of a transport that may send an event more than once."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def saturate_stream_static(triples: DataFrame, saturator: IncrementalSaturator) -> DataFrame:
    """A stream joined with the schema as it is now: complete only while no schema triple arrives."""
    from ..rules.compiled import compile_schema, consequences

    return consequences(triples, compile_schema(saturator.registry.rows()), True)


def instance_schema_interval(instances: DataFrame, schema: DataFrame, within: str = "1 hour") -> DataFrame:
    """Subclass conclusions of instance and schema triples (both with ts) that arrive within an interval: what a bounded window finds, and no more."""
    i = instances.withWatermark("ts", within).alias("i")
    s = schema.withWatermark("ts", within).select(F.col("s").alias("low"), F.col("o").alias("high"), F.col("ts").alias("sts")).alias("c")
    near = F.expr(f"i.o = c.low AND c.sts BETWEEN i.ts - INTERVAL {within} AND i.ts + INTERVAL {within}")
    return i.join(s, near).select("i.s", F.lit("rdf:type").alias("p"), F.col("c.high").alias("o"))
