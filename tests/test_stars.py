import random
import re

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from rivulet.model import local
from rivulet.rules import stars as module
from rivulet.rules.apply import saturate_staged
from rivulet.rules.stars import Star, saturate_stars
from rivulet.schema.closure import closed
from rivulet.stream.groups import by_representatives
from rivulet.vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY, TYPE

from .test_schema_rules import brute, rows

SF = "/root/testdata/sf0.001"


def random_star(rng: random.Random, spark) -> tuple[set, list[Star]]:
    """Two tables about the same few nodes: repeated rows, repeated subjects, classes and nodes that are null or unknown to the schema."""
    own = lambda *of: rng.choice([None, *of])
    one = [(f"n{rng.randrange(5)}", own("c0", "c1", "c9"), own("n0", "n1"), own("n1", "n2"), own("7")) for _ in range(rng.randint(1, 9))]
    two = [(f"n{rng.randrange(5)}", own("c1", "c2"), own("c3", "c1"), own("n3", "n4")) for _ in range(rng.randint(1, 9))]
    parts_one = [(TYPE, F.col("a"), "iri"), ("p0", F.col("b"), "iri"), ("p1", F.col("c"), "iri"), ("p2", F.col("d"), "lit")]
    parts_two = [(TYPE, F.col("a"), "iri"), (TYPE, F.col("b"), "iri"), ("p3", F.col("c"), "iri")]
    given = {(r[0], p, o, k) for r in one for p, o, k in zip((TYPE, "p0", "p1", "p2"), r[1:], ("iri", "iri", "iri", "lit")) if o}
    given |= {(r[0], p, o, "iri") for r in two for p, o in zip((TYPE, TYPE, "p3"), r[1:]) if o}
    tables = [Star(local(spark, one, "s string, a string, b string, c string, d string"), F.col("s"), parts_one), Star(local(spark, two, "s string, a string, b string, c string"), F.col("s"), parts_two)]
    return given, tables


def random_schema(rng: random.Random) -> set:
    classes, props = [f"c{i}" for i in range(6)], [f"p{i}" for i in range(5)]
    kinds = [rng.choice([SUBCLASS, SUBPROPERTY, DOMAIN, RANGE]) for _ in range(rng.randint(1, 11))]
    return {(rng.choice(classes if k == SUBCLASS else props), k, rng.choice(props if k == SUBPROPERTY else classes)) for k in kinds}


@pytest.mark.parametrize("seed", range(5))
def test_stars_agree_with_all_rules(spark, seed, monkeypatch):
    rng = random.Random(seed)
    monkeypatch.setattr(module, "WORD", rng.choice([2, 63]))
    monkeypatch.setattr(module, "LISTED_SUBJECTS", rng.choice([0, 1_000_000]))
    schema = random_schema(rng)
    given, stars = random_star(rng, spark)
    want = brute(given, schema)
    for staged in (False, True):
        assert rows(saturate_stars(stars, closed(schema), staged)) == want


@pytest.mark.parametrize("seed", range(4))
def test_representatives_give_what_all_triples_give(spark, seed):
    rng = random.Random(70 + seed)
    schema = random_schema(rng)
    given, stars = random_star(rng, spark)
    table, asked = local(spark, sorted(closed(schema)), "s string, p string, o string"), []
    saturate = lambda df: asked.append(df.count()) or saturate_staged(df, table, join="shuffle")
    assert rows(by_representatives(stars, saturate)) == brute(given, schema) and len(asked) == 1
    # Of a property below rdf:type the conclusions depend on objects, so all triples are saturated.
    table = local(spark, [("p0", SUBPROPERTY, TYPE)], "s string, p string, o string")
    assert {(s, p, o) for s, p, o, _ in rows(by_representatives(stars, saturate))} == {(s, p, o) for s, p, o, _ in given} | {(s, TYPE, o) for s, p, o, _ in given if p == "p0"}
    assert len(asked) == 3


def test_shuffle_join_shuffles_keys_and_not_triples(spark, monkeypatch):
    """Before, each rule shuffled all triples by key. Now those joined are as many as there are predicates and classes, and the schema isn't broadcast."""
    import rivulet.catalogue as catalogue

    seen, plain = [], catalogue.rules.saturate_staged
    monkeypatch.setattr(catalogue.rules, "saturate_staged", lambda df, schema, **way: seen.append((df, out := plain(df, schema, **way))) or out)
    entry.queries()["saturate_shuffle_join"](spark, SF)
    [(given, made)] = seen
    plan = made._jdf.queryExecution().optimizedPlan().toString()
    assert given.count() < 200 and plan.count("Join ") == plan.count("rightHint=(strategy=shuffle_hash)") >= 4


@pytest.mark.parametrize("name", ["saturate_compiled", "saturate_staged", "bulk_saturate_once"])
def test_edges_of_single_subjects_are_not_shuffled(spark, name):
    """Only nodes with their classes' bits, and hashes, go through an exchange, and the rows of repeated subjects; before, every edge did with its super-properties."""
    plan = entry.queries()[name](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    grouped = re.findall(r"(?:Aggregate|RepartitionByExpression) \[[^\]]*\]", plan)
    repeated = plan.count("Join LeftSemi")
    assert plan.count("Join LeftAnti") == repeated and sum("o_kind" in g for g in grouped) == (repeated > 0)
