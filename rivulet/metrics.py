"""One report per batch; it is kept in the batch's commit marker, so a batch and its report become visible together."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass
class BatchReport:
    batch_id: int
    plan_row: int = 16
    n_schema_in: int = 0
    n_nst: int = 0
    n_quarantined: int = 0
    n_inst_in: int = 0
    n_store_before: int = 0
    n_fetched: int = 0
    n_entries: int = 0
    n_files: int = 0
    n_files_total: int = 0
    n_saturated: int = 0
    n_inferred: int = 0
    n_written: int = 0
    #: Bytes of the batch's stored files.
    n_bytes: int = 0
    #: Triples that the store didn't hold before; -1 where repeats across batches are stored, so it isn't known.
    n_new: int = 0
    t_schema_ms: int = 0
    t_lookup_ms: int = 0
    t_load_ms: int = 0
    t_saturate_ms: int = 0
    t_write_ms: int = 0
    t_total_ms: int = 0
    run_id: str = ""

    @property
    def t_index_ms(self) -> int:
        return self.t_lookup_ms + self.t_load_ms + self.t_write_ms

    @property
    def fetched_fraction(self) -> float:
        return self.n_fetched / self.n_store_before if self.n_store_before else 0.0

    def to_json(self) -> str:
        return json.dumps(asdict(self))


COLUMNS = ", ".join(f"{k} {'string' if k == 'run_id' else 'bigint'}" for k in BatchReport.__dataclass_fields__)


def reports_table(spark: SparkSession, reports: list[BatchReport]) -> DataFrame:
    from .model import local

    return local(spark, [tuple(asdict(r).values()) for r in reports], COLUMNS)


def read_reports(spark: SparkSession, store_path: str) -> DataFrame:
    return spark.read.schema(COLUMNS).json(f"{store_path}/commits/*.json")


def append(spark: SparkSession, reports: list[BatchReport], path: str) -> None:
    """Adds reports to a Parquet table, one folder per run and batch, which a report that comes again replaces."""
    reports_table(spark, reports).coalesce(1).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("run_id", "batch_id").parquet(path)


def appended(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(COLUMNS).parquet(path)


def means(reports: DataFrame) -> DataFrame:
    """Over repeated runs: mean times and counts of every batch."""
    return reports.groupBy("batch_id").agg(F.countDistinct("run_id").alias("runs"), *(F.avg(c).alias(c) for c in ("t_saturate_ms", "t_lookup_ms", "t_load_ms", "t_write_ms", "t_total_ms", "n_fetched")))


def totals(reports: DataFrame) -> DataFrame:
    """Per run: batches, total time, mean time per batch, index share, triples loaded, growth from the first to the last batch."""
    ordered = reports.groupBy("run_id").agg(
        F.count("*").alias("batches"), F.sum("t_total_ms").alias("te_ms"), F.avg("t_saturate_ms").alias("pt_ms"), F.avg(F.col("t_lookup_ms") + F.col("t_load_ms") + F.col("t_write_ms")).alias("index_ms"),
        F.avg("n_fetched").alias("lt"), (F.max_by("t_total_ms", "batch_id") / F.min_by("t_total_ms", "batch_id")).alias("last_over_first"),
    )
    return ordered


def idle(reports: DataFrame, trigger_ms: int) -> DataFrame:
    """run_id, batch_id, idle_ms, idle_share: what each batch leaves unused of a trigger's interval."""
    left = F.greatest(F.lit(0), F.lit(trigger_ms) - F.col("t_total_ms"))
    return reports.select("run_id", "batch_id", left.alias("idle_ms"), (left / trigger_ms).alias("idle_share"))


def idle_ms(trigger_ms: int, batch_ms: int) -> int:
    """Time of a trigger interval that a batch leaves unused."""
    return max(0, trigger_ms - batch_ms)
