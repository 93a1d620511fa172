"""Incremental saturation of a stream of micro-batches.

A batch may bring instance and schema triples. New schema triples are those that the closure of the known and the received ones adds. Stored
triples that they can affect are found by the index and meet the new schema only; what follows is saturated, together with the
batch's own instance triples, under the whole schema, and is stored and indexed. So work follows what is fetched and received, not what is stored.
A schema that outgrows the driver is closed, and applied, by shuffle joins from the batch on that brings it there.

A batch becomes visible with its commit marker, the last thing written. Running a batch again overwrites what it wrote, against the state that the batches before it left.
"""

from __future__ import annotations

import json
import time
import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from ..index import layout as layouts
from ..index import manifest as manifests
from ..index.retrieve import LISTED_KEYS, fetch, folders, from_folders, lookup, schema_keys
from ..metrics import BatchReport
from ..model import TRIPLE_KEY, key_of, kind_of, local
from ..places import delete, file_system, fresh, names_in, write_text
from ..rules.apply import conclusions_staged
from ..rules.compiled import compile_schema, consequences, saturated
from ..rules.fixpoint import saturate_fixpoint
from ..rules.plan import FULL_PLAN, RulePlan, plan_for
from ..schema.closure import bounded_rows
from ..schema.registry import SchemaRegistry
from ..schema.split import guard_schema, guard_table, split_triples
from ..vocab import SUBCLASS

Rows = set[tuple[str, str, str]]
HELD = "s string, p string, o string, reason string"


class IncrementalSaturator:
    """Keeps a store at `path` saturated.

    keys: "nst", fetch by all new schema triples' subjects, or "frontier", by those received and not known before, which is
    enough since the store is saturated. retrieval: "index" or "scan". dedup: "batch", repeats are removed within a batch, or "global", triples
    that are stored already aren't stored again; a report's n_fetched counts rows, so repeats too where they are stored. prune_rules: apply only the rules that the new schema triples' kinds can
    trigger. kernel: "compiled", all consequences of a triple by one join, or "staged", the rules of the plan that the new schema triples' kinds choose, one by one.
    on_meta: what to do with schema triples about the vocabulary: "quarantine", keep them apart in a table, "fail", or "fixpoint", apply them too, which from then on
    repeats all rules over the whole store for each batch.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, keys: str = "nst", retrieval: str = "index", prune_rules: bool = True, dedup: str = "global", layout: str = "bucketed", buckets: int = layouts.BUCKETS, compact_type_rows: bool = False, literal_subjects: str = "skip", on_meta: str = "quarantine", mode: str = "strict", kernel: str = "compiled", run_id: str = ""):
        self.options = dict(keys=keys, retrieval=retrieval, prune_rules=prune_rules, dedup=dedup, layout=layout, buckets=buckets, compact_type_rows=compact_type_rows, literal_subjects=literal_subjects, on_meta=on_meta, mode=mode, kernel=kernel, run_id=run_id or uuid.uuid4().hex)
        self.__dict__ |= self.options
        self.spark, self.path = spark, path or fresh(spark, "store")
        self.registry = SchemaRegistry(spark, f"{self.path}/schema", mode)
        there = set(names_in(spark, self.path))
        found = spark.read.text(f"{self.path}/commits/*.json").collect() if "commits" in there else []
        self.reports: dict[int, BatchReport] = {r.batch_id: r for r in (BatchReport(**json.loads(row[0])) for row in found)}
        self.registry.load([-1, *self.committed])

    @property
    def committed(self) -> list[int]:
        return sorted(self.reports)

    def sibling(self) -> "IncrementalSaturator":
        return IncrementalSaturator(self.spark, None, **self.options)

    # Steps of a batch

    def _received(self, df: DataFrame | None) -> tuple[Rows | None, DataFrame | None, DataFrame | None]:
        """Schema triples of a batch on the driver (None: too many), as a table, and instance triples."""
        if df is None:
            return set(), None, None
        schema_df, instances = split_triples(df)
        return None if self.registry.wide else bounded_rows(schema_df), schema_df, instances

    def _guarded(self, rows: Rows, batch_id: int) -> tuple[Rows, int]:
        """Schema triples that one pass is complete for, and the number of the others, which are kept in the batch's own quarantine table."""
        fine, held = guard_schema(sorted(rows))
        if held and self.on_meta == "fail":
            raise ValueError(f"schema triples about the vocabulary: {held[:3]}")
        self.hold(local(self.spark, held, HELD) if held else None, batch_id)
        return set(fine), len(held)

    def hold(self, held: DataFrame | None, batch_id: int) -> None:
        """Makes these a batch's quarantine table; None: it has none."""
        place = f"{self.path}/quarantine/batch={batch_id}"
        if held is not None:
            held.coalesce(1).write.mode("overwrite").parquet(place)
        elif f"batch={batch_id}" in names_in(self.spark, f"{self.path}/quarantine"):
            delete(self.spark, place)

    def quarantine(self, before: int | None = None) -> DataFrame:
        """s, p, o, reason, batch of the schema triples about the vocabulary that came so far."""
        there = [int(n.split("=")[1]) for n in names_in(self.spark, f"{self.path}/quarantine") if n.startswith("batch=")]
        own = [f"{self.path}/quarantine/batch={b}" for b in there if before is None or b < before]
        schema = f"{HELD}, batch bigint"
        return self.spark.read.schema(schema).option("basePath", f"{self.path}/quarantine").parquet(*own) if own else local(self.spark, [], schema)

    def _derived(self, fetched: DataFrame, nst: Rows) -> DataFrame:
        """What fetched triples entail by the new schema triples, one rule each; the whole schema follows later."""
        if self.kernel == "staged" or not self.prune_rules:
            schema = local(self.spark, sorted(nst), "s string, p string, o string")
            return conclusions_staged(fetched, schema, plan_for(nst) if self.prune_rules else FULL_PLAN, self.literal_subjects)
        return consequences(fetched, compile_schema(nst, chained=False), False, self.literal_subjects)

    def _saturated(self, parts: list[DataFrame], schema: Rows) -> DataFrame:
        """Distinct triples of the parts (TRIPLE_KEY, origin) and of what they entail; a received triple's origin is R even if it is entailed too."""
        base = reduce(DataFrame.unionByName, parts)
        if self.kernel == "staged":
            return self._staged(base, local(self.spark, sorted(schema), "s string, p string, o string"), plan_for(schema), "broadcast")
        return saturated(base, compile_schema(schema), self.literal_subjects, origin=True)

    def _staged(self, base: DataFrame, schema: DataFrame, plan: RulePlan, join: str) -> DataFrame:
        made = conclusions_staged(base.select(*TRIPLE_KEY), schema, plan, self.literal_subjects, join).withColumn("origin", F.lit("E"))
        return base.unionByName(made).groupBy(*TRIPLE_KEY).agg(F.max("origin").alias("origin"))

    def _new_only(self, delta: DataFrame, before: list[int]) -> DataFrame:
        """delta without what is stored; only folders with delta's keys are read, and of few keys only their rows."""
        touched = delta.select(kind_of().alias("kind"), key_of().alias("key")).distinct()
        listed = touched.limit(LISTED_KEYS + 1).collect()
        if len(listed) <= LISTED_KEYS:
            keys = {tuple(r) for r in listed}
            found = lookup(self.spark, self.path, before, keys)
            old = fetch(self.spark, self.path, before, keys, found)
        else:
            found = folders(manifests.manifest(self.spark, self.path, before).join(touched, ["kind", "key"], "left_semi"))
            old = from_folders(self.spark, self.path, found.places).select(*TRIPLE_KEY)
        return delta.join(old, TRIPLE_KEY, "left_anti") if found.places else delta

    def _write_wide(self, schema_df: DataFrame | None, instances: DataFrame | None, batch_id: int, before: list[int], report: BatchReport) -> None:
        """A batch under a schema of any size: it stays in tables, is closed on the cluster and meets triples by shuffle joins, as do the keys of its new triples."""
        t = time.time()
        ms = lambda since: round((time.time() - since) * 1000)
        guarded = guard_table(schema_df.distinct() if schema_df is not None else local(self.spark, [], "s string, p string, o string"))
        held = guarded.filter("reason IS NOT NULL")
        report.n_quarantined = held.count()
        if report.n_quarantined and self.on_meta != "quarantine":
            raise ValueError("schema triples about the vocabulary, beside a schema that is too large for the driver")
        self.hold(held if report.n_quarantined else None, batch_id)
        received = guarded.filter("reason IS NULL").select("s", "p", "o")
        report.n_schema_in = received.count()
        nst = self.registry.absorb_table(received, batch_id)
        kinds = {(None, r[0], None): r[1] for r in nst.groupBy("p").count().collect()}
        plan = plan_for(kinds)
        report.n_nst, report.plan_row, report.t_schema_ms = sum(kinds.values()), plan.row, ms(t)
        parts = [] if instances is None else [instances.select(*TRIPLE_KEY, F.lit("R").alias("origin"))]
        if kinds and before:
            t = time.time()
            keys = nst.select(F.when(F.col("p") == SUBCLASS, "o").otherwise("p").alias("kind"), F.col("s").alias("key")).distinct()
            found = folders(manifests.manifest(self.spark, self.path, before).join(keys, ["kind", "key"], "left_semi"))
            report.n_entries, report.n_files, report.n_fetched, report.t_lookup_ms = found.n_entries, found.n_files, found.n_rows, ms(t)
            if found.places:
                old = from_folders(self.spark, self.path, found.places).join(keys, ["kind", "key"], "left_semi").select(*TRIPLE_KEY)
                parts.append(conclusions_staged(old, nst, plan, self.literal_subjects, "shuffle").withColumn("origin", F.lit("E")))
        if parts:
            t = time.time()
            delta = self._staged(reduce(DataFrame.unionByName, parts), self.registry.table(batch_id + 1), FULL_PLAN, "shuffle")
            if self.dedup == "global" and before:
                delta = delta.join(self.rows(before[-1]).select(*TRIPLE_KEY), TRIPLE_KEY, "left_anti")
            self._write(delta, batch_id)
            report.t_saturate_ms = ms(t)
            t = time.time()
            self._index(batch_id, report)
            report.n_saturated, report.t_write_ms = report.n_written, ms(t)
            report.n_new = report.n_written if self.dedup == "global" or not before else -1

    def _by_fixpoint(self, instances: DataFrame | None, batch_id: int, before: list[int]) -> DataFrame:
        """New triples under schema triples about the vocabulary too: all rules again and again over store and batch. Schema triples that they derive become known."""
        none = local(self.spark, [], "s string, p string, o string, o_kind string")
        own = none if instances is None else instances.select(*TRIPLE_KEY).distinct()
        old = layouts.stored(self.spark, self.path, [b for b in before if self.reports[b].n_written]).select(*TRIPLE_KEY) if before else none
        held = self.quarantine(batch_id + 1).select("s", "p", "o")
        full = saturate_fixpoint(old.unionByName(own), self.registry.table(batch_id + 1).unionByName(held), literal_subjects=self.literal_subjects, with_schema=True)
        schema_df, found = split_triples(full)
        rows = bounded_rows(schema_df)
        if rows is None:
            raise ValueError("schema triples about the vocabulary derive more schema than the driver may hold")
        fine, about = guard_schema(sorted(rows))
        self.registry.put(batch_id, set(fine) - self.registry.rows(batch_id))
        known = {tuple(r) for r in self.quarantine(batch_id).select("s", "p", "o").collect()}
        new = [r for r in about if r[:3] not in known]
        self.hold(local(self.spark, new, HELD) if new else None, batch_id)
        received = own.withColumn("own", F.lit(True))
        origin = F.when(F.col("own"), "R").otherwise("E").alias("origin")
        return found.join(old, TRIPLE_KEY, "left_anti").join(received, TRIPLE_KEY, "left").select(*TRIPLE_KEY, origin)

    def process_batch(self, df: DataFrame | None, batch_id: int) -> BatchReport:
        """Saturates, stores and indexes one batch of triples (s, p, o, o_kind); fits foreachBatch."""
        began = time.time()
        ms = lambda since: round((time.time() - since) * 1000)
        before = [b for b in self.committed if b < batch_id]
        report = BatchReport(batch_id, run_id=self.run_id, n_store_before=sum(self.reports[b].n_written for b in before), n_files_total=sum(self.reports[b].n_files_total for b in before[-1:]))
        received, schema_df, instances = self._received(df)
        known = nst = None
        if received is not None:
            fine, report.n_quarantined = self._guarded(received, batch_id)
            report.n_schema_in, known = len(fine), self.registry.rows(batch_id)
            nst = self.registry.absorb(fine, batch_id)
        if nst is None:
            report.n_inst_in = 0 if instances is None else instances.count()
            self._write_wide(schema_df, instances, batch_id, before, report)
            report.t_total_ms = ms(began)
            self._commit(report)
            return report
        received = fine
        report.n_nst, report.plan_row, report.t_schema_ms = len(nst), plan_for(nst).row, ms(began)

        # Each step ends with an action of its own, so that its time is its own: loading, saturating, writing with indexing.
        held = []
        parts = [] if instances is None else [instances.select(*TRIPLE_KEY, F.lit("R").alias("origin"))]
        report.n_inst_in = 0 if instances is None else instances.count()
        about = self.on_meta == "fixpoint" and bool(names_in(self.spark, f"{self.path}/quarantine"))
        try:
            if about:
                t = time.time()
                self._write(self._by_fixpoint(instances, batch_id, before), batch_id)
                report.t_saturate_ms = ms(t)
                t = time.time()
                self._index(batch_id, report)
                report.n_nst = len(self.registry.versions.get(batch_id, ()))
                report.n_saturated = report.n_new = report.n_written
                report.t_write_ms, parts = ms(t), []
            elif nst and before:
                t = time.time()
                keys = schema_keys(nst if self.keys == "nst" else received - known)
                found = lookup(self.spark, self.path, before, keys)
                report.n_entries, report.n_files, report.n_fetched, report.t_lookup_ms = found.n_entries, found.n_files, found.n_rows, ms(t)
                if found.places:
                    t = time.time()
                    fetched = fetch(self.spark, self.path, before, keys, found if self.retrieval == "index" else None, report.n_store_before).persist(StorageLevel.MEMORY_AND_DISK)
                    held.append(fetched)
                    fetched.count()
                    report.t_load_ms = ms(t)
                    derived = self._derived(fetched, nst).withColumn("origin", F.lit("E"))
                    if self.kernel == "staged":
                        # The staged pass reads its input in each of its branches; this keeps the branches of one pass out of those of the next.
                        derived = derived.persist(StorageLevel.MEMORY_AND_DISK)
                        held.append(derived)
                    parts.append(derived)

            if parts:
                t = time.time()
                delta = self._saturated(parts, self.registry.rows(batch_id + 1))
                if self.dedup == "global" and before:
                    delta = delta.persist(StorageLevel.MEMORY_AND_DISK)
                    held.append(delta)
                    report.n_saturated = delta.count()
                    report.t_saturate_ms = ms(t)
                    t = time.time()
                    self._write(self._new_only(delta, before), batch_id)
                else:
                    # Saturating and writing are one job here, whose time is that of saturating; indexing is what is left.
                    self._write(delta, batch_id)
                    report.t_saturate_ms = ms(t)
                    t = time.time()
                self._index(batch_id, report)
                report.n_saturated = report.n_saturated or report.n_written
                report.t_write_ms = ms(t)
                report.n_new = report.n_written if self.dedup == "global" or not before else -1
        finally:
            for x in held:
                x.unpersist()
        report.t_total_ms = ms(began)
        self._commit(report)
        return report

    def _write(self, rows: DataFrame, batch_id: int) -> None:
        layouts.write_batch(rows, self.path, batch_id, self.layout, self.buckets, self.compact_type_rows)

    def _index(self, batch_id: int, report: BatchReport) -> None:
        report.n_written, report.n_inferred = manifests.append(self.spark, self.path, batch_id)
        report.n_files_total += len(layouts.stored(self.spark, self.path, [batch_id]).inputFiles())
        fs, place = file_system(self.spark, f"{self.path}/triples/batch={batch_id}")
        report.n_bytes = fs.getContentSummary(place).getLength()

    def _commit(self, report: BatchReport) -> None:
        write_text(self.spark, f"{self.path}/commits/{report.batch_id}.json", report.to_json())
        self.reports[report.batch_id] = report

    def store_rows(self, rows: DataFrame, batch_id: int) -> None:
        """Stores saturated rows (with origin) as one batch."""
        report = BatchReport(batch_id, run_id=self.run_id)
        self._write(rows, batch_id)
        self._index(batch_id, report)
        self._commit(report)

    def fork(self) -> "IncrementalSaturator":
        """A saturator of its own over a copy of the store, to go on from the same state in another way."""
        jvm, conf, place = self.spark._jvm, self.spark.sparkContext._jsc.hadoopConfiguration(), fresh(self.spark, "store")
        (fs, old), (other, new) = file_system(self.spark, self.path), file_system(self.spark, place)
        jvm.org.apache.hadoop.fs.FileUtil.copy(fs, old, other, new, False, conf)
        return IncrementalSaturator(self.spark, place, **self.options)

    def bootstrap(self, schema: Rows) -> None:
        """A schema known before the first batch."""
        self.registry.bootstrap(set(schema))

    # Outputs

    def rows(self, batch_id: int | None = None) -> DataFrame:
        """Stored rows up to a batch, with key, kind, origin and batch."""
        there = file_system(self.spark, self.path)[0]
        holds = [b for b in self.committed if (batch_id is None or b <= batch_id) and self.reports[b].n_written + 1 and there.exists(file_system(self.spark, f"{self.path}/triples/batch={b}")[1])]
        return layouts.stored(self.spark, self.path, holds)

    def dataset_at(self, batch_id: int | None = None) -> DataFrame:
        """The saturated triples after a batch, as a set."""
        found = self.rows(batch_id).select(*TRIPLE_KEY)
        return found if self.dedup == "global" else found.dropDuplicates(TRIPLE_KEY)

    def manifest(self, batch_id: int | None = None) -> DataFrame:
        return manifests.manifest(self.spark, self.path, [b for b in self.committed if (batch_id is None or b <= batch_id) and self.reports[b].n_written])

    def register_views(self) -> None:
        """SQL views: saturated, schema_closed, manifest, batch_report."""
        from ..metrics import reports_table

        self.dataset_at().createOrReplaceTempView("saturated")
        self.registry.current().createOrReplaceTempView("schema_closed")
        self.manifest().createOrReplaceTempView("manifest")
        reports_table(self.spark, [self.reports[b] for b in self.committed]).createOrReplaceTempView("batch_report")
