import random
import threading

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from rivulet.baselines.bulk import BulkStars
from rivulet.mapping import tables, workload
from rivulet.mapping.workload import Batch
from rivulet.model import local
from rivulet.rules import stars as module
from rivulet.rules.stars import Star
from rivulet.schema.closure import closed
from rivulet.stream import groups
from rivulet.stream.engine import IncrementalSaturator
from rivulet.stream.groups import StarSaturator
from rivulet.vocab import TYPE

from .test_schema_rules import brute, rows
from .test_stars import random_schema, random_star


@pytest.mark.parametrize("seed", range(4))
def test_any_batches_of_rows_and_schema_give_the_fixpoint_after_each(spark, seed, monkeypatch):
    """Subjects, objects and whole rows are met again in the same and in later batches; every version of the store, its counts by key, a restart, a fork and a compacted store are right."""
    rng = random.Random(40 + seed)
    monkeypatch.setattr(module, "WORD", rng.choice([2, 63]))
    monkeypatch.setattr(groups, "LISTED_SUBJECTS", rng.choice([0, 1_000_000]))
    schema = sorted(random_schema(rng))
    rng.shuffle(schema)
    saturator, given, want, n = StarSaturator(spark, keys=rng.choice(["nst", "frontier"])), set(), [], 3
    for b in range(n):
        own, stars = random_star(rng, spark) if rng.random() < 0.8 else (set(), [])
        part = schema[b * len(schema) // n : (b + 1) * len(schema) // n]
        if b == 2:
            saturator = StarSaturator(spark, saturator.path, saturator.keys) if seed % 2 else saturator.fork()
        before = len(want[-1]) if want else 0
        report = saturator.process_batch(stars, part, b)
        given |= own
        want.append(brute(given, closed(set(schema[: (b + 1) * len(schema) // n]))))
        assert report.n_new == len(want[-1]) - before and report.n_store_before == before
    for b in range(n):
        got = saturator.dataset_at(b)
        assert rows(got) == want[b] and got.count() == len(want[b])
    counted = {k: sum(v.values()) for k, v in saturator.counts.items()}
    keys = [("o", t[2]) if t[1] == TYPE else ("p", t[1]) for t in want[-1]]
    assert {k: v for k, v in counted.items() if v} == {k: keys.count(k) for k in set(keys)}
    merged = saturator.compact(n - 1)
    assert rows(merged.dataset_at()) == want[-1] and merged.dataset_at().count() == len(want[-1]) == merged.reports[n - 1].n_written
    again = saturator.process_batch([], schema[(n - 1) * len(schema) // n :], n - 1)
    assert again.batch_id == n - 1 and saturator.committed == list(range(n))


def test_a_schema_batch_stores_no_rows_again(spark):
    """Before, what a batch of schema triples entails was fetched, derived and written triple by triple."""
    one = Star(local(spark, [("n0", "n1")], "s string, a string"), F.col("s"), [("p0", F.col("a"), "iri")])
    saturator = StarSaturator(spark)
    saturator.process_batch([one], [], 0)
    pieces = list(saturator.pieces)
    report = saturator.process_batch([], [("p0", "rdfs:subPropertyOf", "p1"), ("p1", "rdfs:range", "c0")], 1)
    assert (report.n_fetched, report.n_new) == (1, 2) and saturator.pieces == pieces
    with pytest.raises(ValueError):
        saturator.process_batch([], [("p0", "rdfs:subPropertyOf", TYPE)], 2)


@pytest.mark.parametrize("start", ["raw", "saturated"])
@pytest.mark.parametrize("seed", range(3))
def test_bulk_over_stars_gives_the_fixpoint_after_each_batch(spark, start, seed):
    """Subjects, objects and whole rows are met again in later batches, also where they are part of the last result."""
    rng = random.Random(90 + seed)
    schema, bulk, given = sorted(random_schema(rng)), BulkStars(spark, start), set()
    rng.shuffle(schema)
    for b in range(3):
        own, stars = random_star(rng, spark)
        bulk.process_batch(Batch(b, None, schema[b * len(schema) // 3 : (b + 1) * len(schema) // 3], stars))
        given |= own
        want, got = brute(given, closed(set(schema[: (b + 1) * len(schema) // 3]))), bulk.result.dataset_at()
        assert rows(got) == want and got.count() == len(want) == bulk.result.reports[0].n_written


def test_a_batch_of_rows_costs_few_tasks(spark):
    """Before, what a batch says was kept in as many parts as the session shuffles into, which two jobs went through: some 100 tasks here, most of them with no rows."""
    former, context = spark.conf.get("spark.sql.shuffle.partitions"), spark.sparkContext
    row = lambda *n: [Star(local(spark, [(f"n{i}", f"n{i // 2}", "c0") for i in n], "s string, a string, c string"), F.col("s"), [("p0", F.col("a"), "iri"), (TYPE, F.col("c"), "iri")])]
    saturator = StarSaturator(spark)
    saturator.process_batch(row(1, 2, 3), [], 0)
    spark.conf.set("spark.sql.shuffle.partitions", "40")
    context.setJobGroup("few tasks", "one batch")
    try:
        report = saturator.process_batch(row(3, 4, 5), [("p0", "rdfs:range", "c1")], 1)
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
        spark.conf.set("spark.sql.shuffle.partitions", former)
    told = context.statusTracker()
    ran = [stage for job in told.getJobIdsForGroup("few tasks") for i in told.getJobInfo(job).stageIds if (stage := told.getStageInfo(i))]
    assert 0 < sum(stage.numCompletedTasks for stage in ran) <= 60
    assert report.n_new == 7 and saturator.dataset_at().count() == 13


def test_sheets_are_written_side_by_side(spark):
    """Before, one table's sheet waited for the other's. Calls that run at once keep the caller's job group."""
    met, context = threading.Barrier(2, timeout=20), spark.sparkContext
    context.setJobGroup("side by side", "two calls")
    try:
        call = lambda n: lambda: (met.wait() >= 0, context.getLocalProperty("spark.jobGroup.id"), spark.range(n).count())
        assert groups.side_by_side(spark, [call(2), call(3)]) == [(True, "side by side", 2), (True, "side by side", 3)]
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)


def test_runs_over_stars_make_no_plan_of_triples(spark, monkeypatch):
    """Before, each batch of a workload came with the plan of its single triples, and with the columns of all twelve tables."""
    monkeypatch.setattr(Star, "triples", None)
    made = []
    monkeypatch.setattr(tables, "iri", lambda kind, *keys: made.append(kind) or F.lit(kind))
    batches = workload.by_size(spark, SF, 4)
    assert [len(b.stars) for b in batches] == [6] + [1] * 7 and len(made) < 30


def test_classes_are_looked_up_by_star(spark):
    """Before, each row's class was looked for among the classes of all tables."""
    one, two = (Star(local(spark, [(f"n{i}", f"c{i}") for i in own], "s string, c string"), F.col("s"), [(TYPE, F.col("c"), "iri")]) for own in (range(3), range(2, 7)))
    untyped = Star(one.df, F.col("s"), [("p0", F.col("c"), "iri")])
    assert module.classes_and_rows([one, two, untyped]) == ([{"c0", "c1", "c2"}, {"c2", "c3", "c4", "c5", "c6"}, set()], 11)


NAMES = ["full_diff_incremental_bulk", "incremental_missing_extra_vs_fixpoint", "incremental_schema_last", "approx_distinct_subjects", "batch_growth_lag", "batch_size_sweep_1", "batch_size_sweep_2", "batch_size_sweep_3", "batch_size_sweep_4", "batch_size_sweep_5", "batch_size_sweep_6", "batch_size_sweep_7", "class_rank", "compaction_final", "dataset_at_batch", "fetched_fraction", "incremental_frontier_final"]
SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", NAMES)
def test_queries_store_no_triple_by_itself(spark, name, monkeypatch):
    """Before, their batches went through the store of single triples. Results are compared with SQL, where there is one."""
    monkeypatch.setattr(IncrementalSaturator, "process_batch", None)
    found = entry.queries()[name](spark, SF)
    got = sorted(map(tuple, found.collect()))
    assert got
    if sql := entry.oracle_sql().get(name):
        con = duckdb.connect()
        for table in ("nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
            con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{SF}/{table}.parquet'")
        want = con.execute(sql)
        names = [c[0] for c in want.description]
        assert sorted(map(tuple, found.select(*names).collect())) == sorted(want.fetchall()) and sorted(names) == sorted(found.columns)
