"""Which instance rules a batch's new schema triples can trigger, in order."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from ..vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY


@dataclass(frozen=True)
class RulePlan:
    """row: 1 (all kinds) to 16 (none); stages: rules that run together, in order."""

    row: int
    stages: tuple[tuple[int, ...], ...]

    def text(self) -> str:
        return ">".join(",".join(map(str, s)) for s in self.stages)


def choose_plan(subproperty: bool, domain: bool, range_: bool, subclass: bool) -> RulePlan:
    stages = ((7,) if subproperty else (), (2,) * domain + (3,) * range_, (9,) if subclass else ())
    return RulePlan(16 - (8 * subproperty + 4 * domain + 2 * range_ + subclass), tuple(s for s in stages if s))


def plan_for(rows: Iterable[tuple[str, str, str]]) -> RulePlan:
    kinds = {p for _, p, _ in rows}
    return choose_plan(SUBPROPERTY in kinds, DOMAIN in kinds, RANGE in kinds, SUBCLASS in kinds)


FULL_PLAN = choose_plan(True, True, True, True)
