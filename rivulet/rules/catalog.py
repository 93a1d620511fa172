"""The rules, and which feed which."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Rule:
    number: int
    level: str
    core: bool
    says: str


#: The thirteen entailment rules.
RULES = {
    r.number: r
    for r in (
        Rule(1, "vocabulary", False, "a literal value has a blank node of type Literal"),
        Rule(2, "instance", True, "a subject has the property's domain as type"),
        Rule(3, "instance", True, "an object has the property's range as type"),
        Rule(4, "vocabulary", False, "subjects and objects are resources"),
        Rule(5, "schema", True, "subproperty is transitive"),
        Rule(6, "vocabulary", False, "a property is its own subproperty"),
        Rule(7, "instance", True, "a triple holds with the superproperty"),
        Rule(8, "vocabulary", False, "a class is below Resource"),
        Rule(9, "instance", True, "an instance has the superclass as type"),
        Rule(10, "vocabulary", False, "a class is its own subclass"),
        Rule(11, "schema", True, "subclass is transitive"),
        Rule(12, "vocabulary", False, "a container membership property is below member"),
        Rule(13, "vocabulary", False, "a datatype is below Literal"),
    )
}
#: What a core rule concludes, and what its premises read.
_MAKES = {2: {"type"}, 3: {"type"}, 5: {"subproperty"}, 7: {"property"}, 9: {"type"}, 11: {"subclass"}}
_READS = {2: {"property"}, 3: {"property"}, 5: {"subproperty"}, 7: {"subproperty"}, 9: {"type", "subclass"}, 11: {"subclass"}}


def dependency_graph() -> list[tuple[int, int]]:
    """Edges between core rules: the first's conclusion is a premise of the second. Instance rules 7 and 9 need no edge to themselves, since the closed schema replaces their chains."""
    return sorted((a, b) for a in _MAKES for b in _READS if _MAKES[a] & _READS[b] and (a != b or RULES[a].level == "schema"))


def topological_order() -> list[list[int]]:
    """Stages of rules, each after all that feed it."""
    edges = [(a, b) for a, b in dependency_graph() if a != b]
    left, out = set(_MAKES), []
    while left:
        stage = sorted(r for r in left if not any(b == r and a in left for a, b in edges))
        out.append(stage)
        left -= set(stage)
    return out
