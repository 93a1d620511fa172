import random

import pytest

from rivulet.catalogue import F2, F4, META
from rivulet.mapping.ontology import ONTOLOGY, TEXT_ONTOLOGY, schema_table
from rivulet.mapping.workload import prior_count, schema_order, schema_slices
from rivulet.model import local
from rivulet.rules import apply as rules
from rivulet.rules import catalog, extended
from rivulet.rules.compiled import compile_schema, saturate_compiled
from rivulet.rules.fixpoint import saturate_fixpoint
from rivulet.rules.plan import choose_plan
from rivulet.schema.closure import close_schema, closed
from rivulet.schema.registry import SchemaRegistry
from rivulet.schema.split import guard_schema, split_triples
from rivulet.vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY, TYPE

FIELDS = "s string, p string, o string, o_kind string"


def brute(instances: set, schema: set) -> set:
    """All core rules on plain sets until nothing is new; instances: (s, p, o, kind)."""
    schema, found = set(schema), set(instances)
    while True:
        size = len(schema), len(found)
        for p in (SUBCLASS, SUBPROPERTY):
            schema |= {(a, p, d) for a, q, b in schema if q == p for c, r, d in schema if r == p and b == c}
        for x, q, y in list(schema):
            for s, p, o, k in list(found):
                if q == SUBPROPERTY and p == x:
                    found.add((s, y, o, k))
                if q == DOMAIN and p == x:
                    found.add((s, TYPE, y, "iri"))
                if q == RANGE and p == x and k != "lit":
                    found.add((o, TYPE, y, "iri"))
                if q == SUBCLASS and p == TYPE and o == x:
                    found.add((s, TYPE, y, "iri"))
        if size == (len(schema), len(found)):
            return found


def random_case(rng: random.Random) -> tuple[set, set]:
    classes, props, things = [f"c{i}" for i in range(6)], [f"p{i}" for i in range(4)], [f"n{i}" for i in range(5)]
    schema = set()
    for _ in range(rng.randint(0, 11)):
        kind = rng.choice([SUBCLASS, SUBPROPERTY, DOMAIN, RANGE])
        schema.add((rng.choice(classes if kind == SUBCLASS else props), kind, rng.choice(props if kind == SUBPROPERTY else classes)))
    instances = set()
    for _ in range(rng.randint(1, 12)):
        if rng.random() < 0.4:
            instances.add((rng.choice(things), TYPE, rng.choice(classes), "iri"))
        else:
            lit = rng.random() < 0.3
            instances.add((rng.choice(things), rng.choice(props), "7" if lit else rng.choice(things), "lit" if lit else "iri"))
    return instances, schema


def rows(df) -> set:
    found = [tuple(r) for r in df.collect()]
    assert len(found) == len(set(found))
    return set(found)


def test_sizes_of_the_given_ontologies():
    assert len(set(ONTOLOGY)) == 109 and len(closed(set(ONTOLOGY))) == 321 and len(closed(set(ONTOLOGY), "extended")) == 335
    assert len(set(TEXT_ONTOLOGY)) == 36 and len(closed(set(TEXT_ONTOLOGY))) == 61
    assert schema_order(ONTOLOGY)[:2] == [("c:OrderStatus_F", SUBCLASS, "c:Order"), ("c:Event", SUBCLASS, "c:Activity")]
    assert [prior_count(p) for p in (25, 9, 10)] == [27, 9, 10]


def test_closure_with_cycles_in_both_places(spark):
    df = schema_table(spark, F4)
    here, there = (rows(close_schema(df, where=w)) for w in ("driver", "cluster"))
    assert here == there and len(here) == 18
    assert closed(closed(set(F4))) == here
    extended_here, extended_there = (rows(close_schema(df, "extended", w)) for w in ("driver", "cluster"))
    assert extended_here == extended_there


def test_new_schema_triples():
    registry, known = SchemaRegistry(None), set()
    for b, part in enumerate(schema_slices(ONTOLOGY, 27, 15)):
        received = {tuple(r) for r in part}
        two = SchemaRegistry(None)
        two.versions = {k: v for k, v in registry.versions.items()}
        new = registry.absorb(received, b)
        assert new == two.absorb(received, b, passes=2)
        assert new == closed(known | received) - known
        assert registry.absorb(received, b) == new  # a batch that runs again
        known |= new
    assert not registry.absorb(set(ONTOLOGY[:5]), 99)


@pytest.mark.parametrize("bits", range(16))
def test_rule_plan(bits):
    sp, dom, rng, sc = (bool(bits & k) for k in (8, 4, 2, 1))
    plan = choose_plan(sp, dom, rng, sc)
    assert plan.row == 16 - bits
    assert [n for stage in plan.stages for n in stage] == [7] * sp + [2] * dom + [3] * rng + [9] * sc


def test_dependencies():
    assert set(catalog.dependency_graph()) == {(5, 5), (11, 11), (5, 7), (7, 2), (7, 3), (2, 9), (3, 9), (11, 9)}
    order = [n for stage in catalog.topological_order() for n in stage]
    assert all(order.index(a) <= order.index(b) for a, b in catalog.dependency_graph())


def test_split_and_guard(spark):
    df = local(spark, [("a", SUBCLASS, "b", "iri"), ("x", TYPE, "a", "iri")], FIELDS)
    schema, instances = split_triples(df)
    assert schema.count() == instances.count() == 1
    fine, held = guard_schema(META)
    assert fine == META[:2] and [h[:3] for h in held] == META[2:]


def test_chain_and_cycle(spark):
    assert len(rows(rules.saturate_staged(local(spark, [("s", TYPE, "c1", "iri")], FIELDS), schema_table(spark, sorted(closed(set(F2))))))) == 5
    given = {("x", "p:p", "y", "iri"), ("z", TYPE, "c:d", "iri")}
    found = rows(saturate_compiled(local(spark, sorted(given), FIELDS), compile_schema(closed(set(F4)))))
    assert found == brute(given, set(F4)) and len(found) == 8


def test_property_below_type(spark):
    given, schema = {("a", "p:p0", "c:c0", "iri")}, set(META[:2])
    want = brute(given, schema)
    assert rows(saturate_compiled(local(spark, sorted(given), FIELDS), compile_schema(closed(schema)))) == want
    assert rows(rules.saturate_staged(local(spark, sorted(given), FIELDS), schema_table(spark, sorted(closed(schema))))) == want
    # A range on rdf:type itself needs the fixpoint.
    given, schema = {("a", "p:p0", "c:c0", "iri")}, {("p:p0", DOMAIN, "c:c0"), (TYPE, RANGE, "c:c9")}
    assert rows(saturate_fixpoint(local(spark, sorted(given), FIELDS), schema_table(spark, sorted(schema)))) == brute(given, schema)


@pytest.mark.parametrize("seed", range(6))
def test_staged_compiled_and_fixpoint_agree(spark, seed):
    instances, schema = random_case(random.Random(seed))
    want, df = brute(instances, schema), local(spark, sorted(instances), FIELDS)
    known = closed(schema)
    assert rows(saturate_compiled(df, compile_schema(known))) == want
    if schema:
        table = schema_table(spark, sorted(known))
        assert rows(rules.saturate_staged(df, table)) == want
        assert rows(rules.saturate_staged(df, table, per_rule=True, join="shuffle")) == want
    if seed < 2 and schema:
        assert rows(saturate_fixpoint(df, schema_table(spark, sorted(schema)))) == want


def test_literal_subjects(spark):
    df = local(spark, [("a", "p", "7", "lit")], FIELDS)
    table = compile_schema({("p", RANGE, "c")})
    assert len(rows(saturate_compiled(df, table))) == 1
    assert ("7", TYPE, "c", "iri") in rows(saturate_compiled(df, table, "generalized"))


def test_extended_rules(spark):
    df = local(spark, [("q", TYPE, "rdf:Property", "iri"), ("k", TYPE, "rdfs:Class", "iri"), ("m", TYPE, "rdfs:ContainerMembershipProperty", "iri"), ("d", TYPE, "rdfs:Datatype", "iri"), ("a", "p", "7", "lit")], FIELDS)
    one = lambda n: rows(extended.apply_rule(n, df).select("s", "p", "o"))
    assert one(6) == {("q", SUBPROPERTY, "q")} and one(8) == {("k", SUBCLASS, "rdfs:Resource")} and one(10) == {("k", SUBCLASS, "k")}
    assert one(12) == {("m", SUBPROPERTY, "rdfs:member")} and one(13) == {("d", SUBCLASS, "rdfs:Literal")}
    assert len(one(1)) == 1 and ("a", TYPE, "rdfs:Resource") in one(4) and ("7", TYPE, "rdfs:Resource") not in one(4)
