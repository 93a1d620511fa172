import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
QUICK = ["triples_from_tables", "schema_closure_extended", "rule_plan_table", "rule3_range", "rule1_literal_bnode", "saturate_compiled", "derivation_rule_counts", "query_bgp_star", "event_session_inferred", "ntriples_roundtrip", "udtf_ancestors", "text_ontology_saturation", "quarantine_meta_schema"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    return c


@pytest.mark.parametrize("name", QUICK)
def test_equals_sql(spark, duck, name):
    df, oracle = entry.queries()[name](spark, SF), duck.sql(entry.oracle_sql()[name]).df()
    columns = sorted(df.columns)
    assert columns == sorted(oracle.columns)
    ours = sorted(tuple(map(str, r)) for r in df.select(*columns).collect())
    theirs = sorted(tuple(map(str, r)) for r in oracle[columns].astype(object).where(oracle[columns].notna(), None).values.tolist())
    assert ours == theirs


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_shuffles_of_instances(spark):
    """Triples are shuffled once for the edges; types take one shuffle of distinct (node, key) pairs and one of classes. Schema rows come by broadcast."""
    from rivulet.mapping.ontology import ONTOLOGY
    from rivulet.mapping.tables import to_triples
    from rivulet.rules.compiled import compile_schema, saturate_compiled
    from rivulet.schema.closure import closed

    df = saturate_compiled(to_triples(spark, SF), compile_schema(closed(set(ONTOLOGY))))
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Aggregate ") == 3 and "Cross" not in plan and plan.count("Join ") == plan.count("rightHint=(strategy=broadcast)") == 4
