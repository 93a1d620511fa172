import random

import pandas as pd

from rivulet.model import local
from rivulet.stream.driver import triples_stream
from rivulet.stream.stateful import _SharedTypes, _Types, stateful_types
from rivulet.vocab import SUBCLASS, TYPE


class State:
    """A value or map state that counts calls."""

    def __init__(self):
        self.value, self.keys, self.calls = None, {}, 0

    def get(self):
        self.calls += 1
        return self.value

    def update(self, value):
        self.calls, self.value = self.calls + 1, value

    def containsKey(self, key):
        self.calls += 1
        return key in self.keys

    def updateValue(self, key, value):
        self.calls, self.keys[key] = self.calls + 1, value


class Handle:
    def __init__(self):
        self.state = State()

    def getMapState(self, *_):
        return self.state

    getValueState = getMapState


def test_two_calls_on_the_state_for_a_subject():
    handle, types = Handle(), _Types({"a": ["b", "c"], "d": ["c", "e"]})
    types.init(handle)
    step = lambda *classes: [tuple(r) for part in types.handleInputRows(("x",), iter([pd.DataFrame({"o": [c]}) for c in classes]), None) for r in part.itertuples(index=False)]
    assert step("a", "a") == [("x", "a"), ("x", "b"), ("x", "c")] and handle.state.calls == 2
    assert step("d") == [("x", "d"), ("x", "e")] and handle.state.calls == 4
    assert step("a", "d") == [] and handle.state.calls == 5


ABOVE = {"a": ["b", "c"], "d": ["c", "e"]}


def steps(types, key, batches):
    """What each micro-batch gives, as pairs; its rows come in parts of two."""
    out = []
    for rows in batches:
        parts = [pd.DataFrame(rows[i : i + 2], columns=["s", "o"], dtype=object) for i in range(0, len(rows), 2)]
        out.append([tuple(r) for part in types.handleInputRows(key, iter(parts), None) for r in part.itertuples(index=False)])
    return out


def test_subjects_share_a_state():
    handle, types = Handle(), _SharedTypes(ABOVE)
    types.init(handle)
    found = steps(types, (0,), [[("x", "a"), ("y", "d"), ("x", "a"), ("x", "d"), ("é\n", "f")], [("y", "a"), ("x", "e"), (None, "a")], [("x", "a"), ("y", "d"), (None, "c")]])
    assert found[0] == [("x", "a"), ("x", "b"), ("x", "c"), ("y", "d"), ("y", "c"), ("y", "e"), ("x", "d"), ("x", "e"), ("é\n", "f")]
    assert found[1:] == [[("y", "a"), ("y", "b"), (None, "a"), (None, "b"), (None, "c")], []]
    # Read once a micro-batch for all subjects, written in the two that bring something.
    assert handle.state.calls == 5


def test_shared_states_in_a_stream(spark, tmp_path):
    """Over several micro-batches each class of a subject comes once, whether subjects share states or not."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    rng, given = random.Random(3), set()
    for i in range(3):
        rows = [(f"s{rng.randrange(12)}", TYPE, rng.choice("adfce"), "iri") for _ in range(25)] + [("s1", "p:q", "a", "iri")]
        given |= {(s, o) for s, p, o, _ in rows if p == TYPE}
        local(spark, rows, "s string, p string, o string, o_kind string").coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    schema = {(s, SUBCLASS, o) for s, own in ABOVE.items() for o in own}
    expected = sorted({(s, c) for s, o in given for c in [o, *ABOVE.get(o, [])]})
    for states in (3, 0):
        out = f"{tmp_path}/out-{states}"
        stream = stateful_types(triples_stream(spark, f"{tmp_path}/in/*"), schema, states)
        query = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", f"{out}-checkpoint").trigger(availableNow=True).start()
        query.awaitTermination()
        assert len([p for p in query.recentProgress if p["numInputRows"]]) == 3
        assert sorted(tuple(r) for r in spark.read.parquet(out).collect()) == expected
