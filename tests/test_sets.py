import random

import pytest

from rivulet.model import local
from rivulet.relational import sets

FIELDS = "s string, p string, o string, o_kind string"


def diff(df) -> dict:
    return {r["status"]: r["n"] for r in df.collect()}


@pytest.mark.parametrize("lost", [0, 1, 40])
def test_differences_are_found_triple_by_triple(spark, lost):
    rng = random.Random(lost)
    full = [(f"s{i}", f"p{i % 3}", f"o{i % 7}", rng.choice(["iri", "lit"])) for i in range(300)]
    one, two = local(spark, full[lost:], FIELDS), local(spark, full[: len(full) - lost], FIELDS)
    want = {"both": 300 - 2 * lost} | ({"left": lost, "right": lost} if lost else {})
    assert diff(sets.full_diff(one, two)) == want
    assert [tuple(r) for r in sets.missing_extra(one, two).collect()] == [(lost, lost)]
    # Of one triple the kind alone differs, and sides with nothing in common or nothing at all.
    odd = local(spark, [*full[:-1], (*full[-1][:3], "bnode")], FIELDS)
    assert diff(sets.full_diff(local(spark, full, FIELDS), odd)) == {"both": 299, "left": 1, "right": 1}
    assert diff(sets.full_diff(one, one.limit(0))) == {"left": 300 - lost} and diff(sets.full_diff(one.limit(0), one.limit(0))) == {}


def test_alike_sets_are_compared_without_a_join(spark):
    """Before, every triple of both sides was shuffled by all its columns."""
    one = local(spark, [(f"s{i}", "p", "o", "iri") for i in range(50)], FIELDS)
    for found in (sets.full_diff(one, one), sets.missing_extra(one, one)):
        assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString()
