import pytest
from pyspark.sql import functions as F

from rivulet.baselines.bulk import BulkStars, resaturate
from rivulet.mapping.workload import Batch
from rivulet.model import local
from rivulet.rules.stars import Star
from rivulet.vocab import TYPE


def triples():
    raise AssertionError("triples of the rows are made")


def batches(spark):
    """Two tables with the same columns, a node that is met again in both ways, and schema triples before and after their rows."""
    star = lambda *rows: [Star(local(spark, list(rows), "s string, a string, c string"), F.col("s"), [("p0", F.col("a"), "iri"), (TYPE, F.col("c"), "iri")])]
    return [
        Batch(0, triples, [("p0", "rdfs:range", "c1")], star(("n1", "n2", "c0"), ("n3", "n4", None))),
        Batch(1, triples, [("c1", "rdfs:subClassOf", "c2"), ("p0", "rdfs:subPropertyOf", "p1")], star(("n2", "n1", "c0"), ("n5", None, "c0"))),
        Batch(2, None, [("p1", "rdfs:domain", "c3"), ("c0", "rdfs:subClassOf", "c1")], []),
    ]


@pytest.mark.parametrize("start", ["raw", "saturated"])
def test_bulk_goes_over_rows(spark, start):
    """Before, the triples of all rows and what they entail were made, shuffled and written for each batch."""
    found = {tuple(r)[:3] for r in resaturate(spark, batches(spark), start).collect()}
    edges = {("n1", "n2"), ("n3", "n4"), ("n2", "n1")}
    classes = {"n1": "c0 c1 c2 c3", "n2": "c0 c1 c2 c3", "n3": "c3", "n4": "c1 c2", "n5": "c0 c1 c2"}
    assert found == {(s, p, o) for s, o in edges for p in ("p0", "p1")} | {(s, TYPE, c) for s, own in classes.items() for c in own.split()}


@pytest.mark.parametrize("start", ["raw", "saturated"])
def test_each_result_is_written_whole(spark, start):
    """No table of a result is one of an earlier result or of what was received; each has all rows."""
    bulk, paths = BulkStars(spark, start), set()
    for b, n_rows in zip(batches(spark), (2, 4, 4)):
        made = bulk.process_batch(b)
        own = {p.path for p in made.pieces}
        assert all(p.startswith(made.path) for p in own) and not own & paths
        paths |= own
        nodes = {r[0] for p in made.pieces if p.kind == "nodes" for r in spark.read.parquet(p.path).select("node").collect()}
        assert len(nodes) == (4 if n_rows == 2 else 5)
        edges = made.dataset_at().filter("p = 'p0'").count()
        assert edges == (2 if n_rows == 2 else 3)
