import glob
import os
import re

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
MOVED = [
    "schema_closure_extended",
    "schema_closure_cycle",
    "rule_plan_table",
    "rule_dependency_edges",
    "rule9_chain_lemma",
    "rule10_class_reflexive",
    "rule12_container_member",
    "rule13_datatype_literal",
    "rule6_property_reflexive",
    "rule8_class_resource",
    "quarantine_meta_schema",
    "quarantine_table",
]


@pytest.mark.parametrize("name", MOVED)
def test_job_is_done_on_a_given_table(spark, name):
    """These queries made their input up before."""
    oracle = entry.oracle_sql()[name]
    assert re.search(r"FROM (customer|orders|events)\b", oracle)
    duck = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        duck.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    df = entry.queries()[name](spark, SF)
    columns = ", ".join(f'"{c}"' for c in df.columns)
    ours, theirs = df.collect(), duck.sql(f"SELECT {columns} FROM ({oracle})").fetchall()
    assert ours and sorted(map(tuple, ours)) == sorted(theirs)
