"""Classes of resources kept as streaming state, for a schema that doesn't change."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..vocab import SUBCLASS, TYPE

#: States that subjects share, some 1,500 subjects each at six million.
STATES = 4096


class _Types(StatefulProcessor):
    """Emits each class of a subject once: its own and those above it."""

    def __init__(self, above: dict[str, list[str]]):
        self.above = above

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.seen = handle.getValueState("seen", "classes array<string>")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:
        # Each call on the state goes to the JVM and back, so a subject's classes are read at once, and written only if some are new.
        found = self.seen.get()
        known = dict.fromkeys(found[0]) if found else {}
        before, out = len(known), []
        for part in rows:
            for cls in part["o"]:
                for c in [cls, *self.above.get(cls, [])]:
                    if c not in known:
                        known[c] = None
                        out.append(c)
        if len(known) > before:
            self.seen.update((list(known),))
        # Objects: without rows pandas would take numbers, which Spark refuses as text.
        yield pd.DataFrame({"s": [key[0]] * len(out), "o": out}, dtype=object)

    def close(self) -> None:
        pass


class _SharedTypes(StatefulProcessor):
    """The same for subjects that share a state: each subject's number of a set of classes, and the sets. So calls on the state follow the number of states, not that of subjects."""

    def __init__(self, above: dict[str, list[str]]):
        self.above = above

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.seen = handle.getValueState("seen", "subjects binary, sets array<array<string>>")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:
        found = self.seen.get()
        sets = [tuple(x) for x in found[1]] if found else [()]
        known = _subjects(found[0]) if found else {}
        number = {frozenset(x): i for i, x in enumerate(sets)}
        # From a set by a class: the set that follows, and the classes that it has beyond.
        steps: dict[tuple, tuple[int, list]] = {}
        changed = False
        for part in rows:
            who, news = [], []
            for s, cls in zip(part["s"], part["o"]):
                at = known.get(s, 0)
                step = steps.get((at, cls))
                if step is None:
                    new = [c for c in dict.fromkeys([cls, *self.above.get(cls, [])]) if c not in sets[at]]
                    i = number.setdefault(frozenset([*sets[at], *new]), len(sets))
                    if i == len(sets):
                        sets.append((*sets[at], *new))
                    step = steps[(at, cls)] = (i, new)
                if step[1]:
                    known[s] = step[0]
                    who.append(s)
                    news.append(step[1])
            changed = changed or bool(who)
            yield pd.DataFrame({"s": np.repeat(np.array(who, dtype=object), [len(x) for x in news]), "o": [c for x in news for c in x]}, dtype=object)
        if changed:
            self.seen.update((_packed(known), [list(x) for x in sets]))

    def close(self) -> None:
        pass


def _packed(known: dict[str, int]) -> bytes:
    """Subjects and numbers of their sets as an Arrow stream: one value for the JVM."""
    batch = pa.record_batch([pa.array(known.keys(), pa.string()), pa.array(known.values(), pa.int32())], names=["s", "i"])
    out = pa.BufferOutputStream()
    with pa.ipc.new_stream(out, batch.schema) as writer:
        writer.write_batch(batch)
    return out.getvalue().to_pybytes()


def _subjects(packed: bytes) -> dict[str, int]:
    table = pa.ipc.open_stream(bytes(packed)).read_all()
    return dict(zip(table["s"].to_pylist(), table["i"].to_pylist()))


def stateful_types(triples: DataFrame, closed_schema: set[tuple[str, str, str]], states: int = STATES) -> DataFrame:
    """s, o: new classes of subjects from a stream of triples. Subjects are dealt over so many states by their hash; 0: each has its own.

    A micro-batch reads, and where it brings anything new writes, each state that one of its subjects is in as a whole: more states
    suit small batches on many subjects. Their number is fixed for a checkpoint.
    """
    above: dict[str, list[str]] = {}
    for s, p, o in sorted(closed_schema):
        if p == SUBCLASS:
            above.setdefault(s, []).append(o)
    typed = triples.filter(F.col("p") == TYPE)
    if states:
        grouped, types = typed.select(F.pmod(F.xxhash64("s"), F.lit(states)).alias("state"), "s", "o").groupBy("state"), _SharedTypes(above)
    else:
        grouped, types = typed.select("s", "o").groupBy("s"), _Types(above)
    return grouped.transformWithStateInPandas(types, "s string, o string", "Append", "none")
