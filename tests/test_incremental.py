import random

import pytest

from rivulet import provenance, query
from rivulet.baselines import bulk
from rivulet.catalogue import F2, worked_example
from rivulet.index.compact import compact
from rivulet.index.retrieve import fetch, lookup
from rivulet.io import ntriples
from rivulet.mapping.ontology import schema_table
from rivulet.model import local
from rivulet.schema.closure import closed
from rivulet.stream import driver
from rivulet.stream.engine import IncrementalSaturator
from rivulet.vocab import SUBCLASS, TYPE

from .test_schema_rules import FIELDS, brute, random_case, rows


@pytest.fixture(scope="module")
def example(spark):
    return worked_example(spark)


def test_worked_example(spark, example):
    reports = [example.reports[b] for b in range(1, 8)]
    assert [r.n_written for r in reports] == [3, 1, 1, 1, 2, 1, 3]
    assert [r.n_store_before for r in reports] == [0, 3, 4, 5, 6, 8, 9]
    assert reports[-1].n_nst == 5 and example.dataset_at().count() == 12 and example.dataset_at(4).count() == 6
    # Only batch 4 holds the new subproperty's triples.
    assert {b for b, _, _ in lookup(spark, example.path, list(range(1, 7)), {("p", "hasContactA")}).places} == {4}


def test_frontier_and_other_ways_agree(spark, example):
    want = rows(example.dataset_at())
    for options in ({"keys": "frontier"}, {"dedup": "batch"}, {"layout": "per_key"}, {"retrieval": "scan", "prune_rules": False, "layout": "sorted", "compact_type_rows": True}):
        assert rows(worked_example(spark, **options).dataset_at()) == want, options
    assert rows(compact(example, 7).dataset_at()) == want


def test_a_batch_that_runs_again_and_a_restart(spark, example):
    before = rows(example.dataset_at())
    again = IncrementalSaturator(spark, example.path)
    assert again.committed == example.committed and again.registry.rows() == example.registry.rows()
    again.process_batch(local(spark, [("paper", SUBCLASS, "publication", "iri"), ("hasContactA", "rdfs:subPropertyOf", "hasAuthor", "iri")], FIELDS), 7)
    assert rows(again.dataset_at()) == before


@pytest.mark.parametrize("seed", range(3))
def test_any_split_and_order_gives_the_fixpoint(spark, seed):
    rng = random.Random(100 + seed)
    instances, schema = random_case(rng)
    parts = [(*t, "iri") for t in schema] + sorted(instances)
    rng.shuffle(parts)
    n = rng.randint(2, 4)
    saturator = IncrementalSaturator(spark, keys=rng.choice(["nst", "frontier"]), dedup=rng.choice(["batch", "global"]), buckets=3)
    for b in range(n):
        own = parts[b * len(parts) // n : (b + 1) * len(parts) // n]
        saturator.process_batch(local(spark, own + own[:1], FIELDS) if own else None, b)
    assert rows(saturator.dataset_at()) == brute(instances, schema)


def test_index_equals_scan(spark, example):
    keys, before = {("o", "paper"), ("p", "hasTitle")}, list(range(1, 8))
    assert rows(fetch(spark, example.path, before, keys, lookup(spark, example.path, before, keys))) == rows(fetch(spark, example.path, before, keys, None))


def test_stream_with_restart(spark, tmp_path):
    saturator = IncrementalSaturator(spark)
    parts = [[("x", TYPE, "c1", "iri")], [("c1", SUBCLASS, "c2", "iri")], [("c2", SUBCLASS, "c3", "iri"), ("y", TYPE, "c2", "iri")]]
    for i, own in enumerate(parts):
        local(spark, own, FIELDS).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        driver.start(driver.triples_stream(spark, f"{tmp_path}/in"), saturator, f"{tmp_path}/checkpoint").awaitTermination()
        saturator = IncrementalSaturator(spark, saturator.path)
    assert {(s, o) for s, _, o, _ in rows(saturator.dataset_at())} == {("x", "c1"), ("x", "c2"), ("x", "c3"), ("y", "c2"), ("y", "c3")}


def test_schema_about_the_vocabulary(spark):
    bad = local(spark, [(TYPE, "rdfs:range", "c9", "iri"), ("a", TYPE, "c", "iri")], FIELDS)
    saturator = IncrementalSaturator(spark)
    assert saturator.process_batch(bad, 0).n_quarantined == 1 and saturator.dataset_at().count() == 1
    with pytest.raises(ValueError):
        IncrementalSaturator(spark, on_meta="fail").process_batch(bad, 0)


def test_single_valued_map_loses_superclasses(spark):
    schema = schema_table(spark, sorted(closed(set(F2))))
    df = local(spark, [("s", TYPE, "c1", "iri")], FIELDS)
    assert bulk.subclass_only(df, schema).count() == 4 and bulk.subclass_single_valued(df, schema).count() == 1


def test_derivations(spark):
    known = closed(set(F2) | {("p", "rdfs:domain", "c1")})
    found = provenance.derive(local(spark, [("s", "p", "o", "iri")], FIELDS), schema_table(spark, sorted(known)))
    assert {r["valid"] for r in provenance.check_derivations(found, known).collect()} == {True}
    best = provenance.explain_triple(provenance.shortest(found), "s", TYPE, "c5").select(provenance.rules_text(found["path"])).first()[0]
    assert best == "2>9"
    long = [(9, "c1", SUBCLASS, "c3"), (9, "c3", SUBCLASS, "c5")]
    assert provenance.normalize(long) == [(9, "c1", SUBCLASS, "c5")]


def test_rewriting_equals_querying_the_saturation(spark):
    instances, schema = random_case(random.Random(5))
    df, known = local(spark, sorted(instances), FIELDS), closed(schema)
    full = local(spark, sorted(brute(instances, schema)), FIELDS)
    for c in ("c0", "c3"):
        assert rows(query.rewrite_instances_of(df, c, known)) == rows(query.instances_of(full, c))
    assert query.match(full, [("?x", TYPE, "?c"), ("?x", "?p", "?y")]).count() >= 0


def test_ntriples(spark, tmp_path):
    lines = ['<a> <p> <b> .', '_:x <p> _:y . # note', '<a> <p> "plain" .', '<a> <p> "4"^^<int> .', '<a> <p> "ciao"@it-IT .', r'<a> <p> "q\" b\\ n\n ué" .', "# only a comment", "", "<a> <p> <b>", '"l" <p> <b> .']
    (tmp_path / "in.nt").write_text("\n".join(lines), encoding="utf-8")
    found = ntriples.read(spark, str(tmp_path / "in.nt"))
    assert found.filter("malformed is not null").count() == 2
    good = {tuple(r) for r in found.filter("malformed is null").select("s", "p", "o", "o_kind", "o_dtype", "o_lang").collect()}
    assert ("a", "p", "4", "lit", "int", None) in good and ("a", "p", "ciao", "lit", None, "it-IT") in good and ("_:x", "p", "_:y", "bnode", None, None) in good and ("a", "p", 'q" b\\ n\n ué', "lit", None, None) in good
    ntriples.write(ntriples.read(spark, str(tmp_path / "in.nt"), "DROPMALFORMED"), str(tmp_path / "out"))
    assert {tuple(r) for r in ntriples.read(spark, str(tmp_path / "out"), "DROPMALFORMED").collect()} == good
    ntriples.register_source(spark)
    assert spark.read.format("ntriples").option("path", str(tmp_path / "in.nt")).load().count() == 6


def _example_store(spark):
    from rivulet.catalogue import F1_BATCHES, F1_LAST, F1_SCHEMA
    from rivulet.model import local

    saturator = IncrementalSaturator(spark)
    saturator.bootstrap(set(F1_SCHEMA))
    for i, row in enumerate(F1_BATCHES):
        saturator.process_batch(local(spark, [row], "s string, p string, o string, o_kind string"), i + 1)
    saturator.process_batch(local(spark, [(*r, "iri") for r in F1_LAST], "s string, p string, o string, o_kind string"), 7)
    return saturator


def test_counts_and_times_of_batches(spark):
    from rivulet.model import local

    saturator = _example_store(spark)
    reports = [saturator.reports[b] for b in sorted(saturator.reports)]
    assert [r.n_inst_in for r in reports] == [1] * 6 + [0]
    assert [r.n_new for r in reports] == [3, 1, 1, 1, 2, 1, 3]
    assert reports[-1].n_files >= 1 and reports[-1].n_entries >= reports[-1].n_files and reports[-1].n_files_total > 0
    for r in reports:
        parts = (r.t_schema_ms, r.t_lookup_ms, r.t_load_ms, r.t_saturate_ms, r.t_write_ms)
        assert r.t_saturate_ms > 0 and r.t_write_ms > 0 and sum(parts) <= r.t_total_ms + len(parts) and sum(parts) >= 0.6 * r.t_total_ms
    meta = local(spark, [("rdf:type", "rdfs:range", "c:x", "iri")], "s string, p string, o string, o_kind string")
    assert saturator.process_batch(meta, 8).n_quarantined == 1 and saturator.process_batch(None, 9).n_quarantined == 0


def test_compacted_store_after_a_restart(spark):
    from rivulet.index.compact import compact
    from rivulet.model import local

    merged = compact(_example_store(spark), 7)
    again = IncrementalSaturator(spark, merged.path)
    assert again.registry.rows() == merged.registry.rows() != set()
    report = again.process_batch(local(spark, [("doi9", "hasTitle", "X", "lit")], "s string, p string, o string, o_kind string"), 8)
    assert report.n_new == 4


def test_fork_goes_on_alone(spark):
    from rivulet.model import local

    first = _example_store(spark)
    other = first.fork()
    other.process_batch(local(spark, [("doi9", "hasTitle", "X", "lit")], "s string, p string, o string, o_kind string"), 8)
    assert other.dataset_at().count() == first.dataset_at().count() + 4 and first.committed == list(range(1, 8))


def test_schema_about_the_vocabulary_by_fixpoint_and_its_quarantine(spark):
    """Batches of mixed triples, some of which constrain vocabulary terms, end where all rules over all triples end; the quarantine is found again after a restart."""
    from rivulet.catalogue import META
    from rivulet.rules.fixpoint import saturate_fixpoint

    given = [("a", "p:p0", "k", "iri"), ("x", TYPE, "c:c0", "iri"), ("u", "p:p1", "v", "iri"), ("y", TYPE, "u", "iri"), ("z", "p:p1", "w", "iri"), ("t", TYPE, "z", "iri")]
    saturator = IncrementalSaturator(spark, on_meta="fixpoint")
    for b, own in enumerate((given[:2], [(*r, "iri") for r in META], given[2:])):
        saturator.process_batch(local(spark, own, FIELDS), b)
    want = saturate_fixpoint(local(spark, given, FIELDS), local(spark, META, "s string, p string, o string"))
    assert rows(saturator.dataset_at()) == rows(want) and saturator.dataset_at().count() == saturator.rows().count()
    assert {("u", SUBCLASS, "v"), ("z", SUBCLASS, "w")} <= saturator.registry.rows()
    origins = {(r["s"], r["p"], r["o"]): r["origin"] for r in saturator.rows().collect()}
    assert origins[("y", TYPE, "v")] == "E" and origins[("y", TYPE, "u")] == "R"

    held = IncrementalSaturator(spark)
    held.process_batch(local(spark, [(*r, "iri") for r in META], FIELDS), 0)
    again = IncrementalSaturator(spark, held.path)
    assert {r["s"] for r in again.quarantine().collect()} == {TYPE, "p:p1"}
    again.process_batch(local(spark, [("c:c0", SUBCLASS, "c:c1", "iri")], FIELDS), 0)
    assert again.quarantine().count() == 0


@pytest.mark.parametrize("seed", range(2))
def test_a_schema_beyond_the_driver(spark, seed, monkeypatch):
    """With a low limit the schema outgrows the driver on the way; joins then give the same store, also after a restart and compaction."""
    from rivulet.schema import closure

    monkeypatch.setattr(closure, "DRIVER_ROWS", 4)
    monkeypatch.setattr(closure.bounded_rows, "__defaults__", (4,))
    rng = random.Random(40 + seed)
    instances, schema = random_case(rng)
    schema |= {(f"c{i}", SUBCLASS, f"c{i + 1}") for i in range(4)}
    parts = [(*t, "iri") for t in schema] + sorted(instances)
    rng.shuffle(parts)
    saturator = IncrementalSaturator(spark, dedup=("global", "batch")[seed], buckets=3)
    for b in range(3):
        saturator.process_batch(local(spark, parts[b * len(parts) // 3 : (b + 1) * len(parts) // 3], FIELDS), b)
        saturator = IncrementalSaturator(spark, saturator.path, dedup=saturator.dedup, buckets=3)
    assert saturator.registry.wide and rows(saturator.dataset_at()) == brute(instances, schema)
    assert {tuple(r) for r in saturator.registry.table().collect()} == closed(schema)
    merged = compact(saturator, 2)
    assert merged.registry.wide and rows(merged.dataset_at()) == brute(instances, schema)


def test_rule_plans_as_the_kernel(spark, example):
    assert rows(worked_example(spark, kernel="staged").dataset_at()) == rows(example.dataset_at())


def test_many_keys_of_a_delta(spark, monkeypatch):
    """More keys than are listed are joined, with the same new triples."""
    from rivulet.stream import engine

    monkeypatch.setattr(engine, "LISTED_KEYS", 1)
    first = IncrementalSaturator(spark)
    own = [("a", TYPE, f"c{i}", "iri") for i in range(5)]
    assert first.process_batch(local(spark, own[:3], FIELDS), 0).n_new == 3
    assert first.process_batch(local(spark, own, FIELDS), 1).n_new == 2


def test_watermarks_and_reports(spark, tmp_path):
    from rivulet import metrics

    stream = driver.triples_stream(spark, str(tmp_path)).withColumn("ts", driver.F.current_timestamp()).withWatermark("ts", "1 hour")
    with pytest.raises(ValueError):
        driver.never_drop_schema(stream)
    reports = [metrics.BatchReport(b, t_total_ms=400 * (b + 1), run_id="r") for b in range(3)]
    for own in (reports[:2], reports[1:]):
        metrics.append(spark, own, f"{tmp_path}/reports")
    assert metrics.appended(spark, f"{tmp_path}/reports").count() == 3
    found = {r["batch_id"]: (r["idle_ms"], r["idle_share"]) for r in metrics.idle(metrics.reports_table(spark, reports), 1000).collect()}
    assert found == {0: (600, 0.6), 1: (200, 0.2), 2: (0, 0.0)}


@pytest.mark.parametrize("mode", ["strict", "extended"])
def test_closure_by_new_edges(mode):
    """Adding a schema in parts, cycles included, gives the closure of all of it."""
    from rivulet.schema.closure import added

    for seed in range(300):
        rng = random.Random(seed)
        schema = sorted(random_case(rng)[1] | random_case(rng)[1])
        rng.shuffle(schema)
        known = set()
        for i in range(0, len(schema), 3):
            known |= added(known, set(schema[i : i + 3]), mode)
        assert known == closed(set(schema), mode), seed
    chain = {(f"c{i}", SUBCLASS, f"c{i + 1}") for i in range(20)}
    assert added(set(), chain, mode, 30) is None and len(added(set(), chain, mode, 300)) == 210
