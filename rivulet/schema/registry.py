"""The known schema, its versions, and what each batch adds to it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import local
from ..places import delete, file_system, names_in
from ..vocab import SCHEMA_PREDICATES
from . import closure
from .closure import Rows, added, close_schema, closed

_FIELDS = "s string, p string, o string"


class SchemaRegistry:
    """The closed schema; each version's new triples are a table under `path`, if one is given.

    Up to DRIVER_ROWS triples it is also held on the driver. Beyond them it is `wide`: only the tables hold it, and joins close it.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, mode: str = "strict"):
        self.spark, self.path, self.mode = spark, path, mode
        self.versions: dict[int, Rows] = {}
        self.wide = False

    def _stored(self, batch_ids: list[int]) -> list[int]:
        there = set(names_in(self.spark, self.path)) if self.path else set()
        return [b for b in batch_ids if f"version={b}" in there]

    def _read(self, batch_ids: list[int]) -> DataFrame:
        """s, p, o, version of the given versions' tables."""
        schema = f"{_FIELDS}, version bigint"
        return self.spark.read.schema(schema).option("basePath", self.path).parquet(*[f"{self.path}/version={b}" for b in batch_ids]) if batch_ids else local(self.spark, [], schema)

    def load(self, batch_ids: list[int]) -> None:
        """Reads the versions of committed batches after a restart, in one job."""
        own = self._stored(batch_ids)
        found = self._read(own).limit(closure.DRIVER_ROWS + 1).collect() if own else []
        self.wide = len(found) > closure.DRIVER_ROWS
        for s, p, o, b in [] if self.wide else found:
            self.versions.setdefault(b, set()).add((s, p, o))

    def rows(self, before: int | None = None) -> Rows:
        """All known triples, or those of versions below `before`."""
        if self.wide:
            raise ValueError(f"the schema has more than {closure.DRIVER_ROWS} triples: use table()")
        return set().union(*(v for b, v in self.versions.items() if before is None or b < before))

    def table(self, before: int | None = None) -> DataFrame:
        """The same as a table, of any size."""
        if not self.wide:
            return local(self.spark, sorted(self.rows(before)), _FIELDS)
        every = [int(n.split("=")[1]) for n in names_in(self.spark, self.path) if n.startswith("version=")]
        return self._read([b for b in every if before is None or b < before]).select("s", "p", "o")

    def bootstrap(self, rows: Rows) -> Rows:
        """A schema that is known before the first batch."""
        return self.absorb(rows, -1)

    def absorb(self, received: Rows, batch_id: int, passes: int = 1) -> Rows | None:
        """New schema triples: the closure of known and received ones without the known. With two passes the received part is closed alone first; the result is the same. None, and nothing kept, if they are too many for the driver."""
        known = self.rows(batch_id)
        received = {r for r in received if r[1] in SCHEMA_PREDICATES}
        if passes == 2:
            received = closed(received, self.mode)
        new = added(known, received, self.mode, closure.DRIVER_ROWS if self.path else None)
        if new is not None:
            self.put(batch_id, new)
        return new

    def absorb_table(self, received: DataFrame, batch_id: int) -> DataFrame:
        """absorb() for a schema of any size, by joins; the registry is wide from here on."""
        known = self.table(batch_id)
        whole = close_schema(known.unionByName(received.select("s", "p", "o")), self.mode, "cluster")
        whole.join(known, ["s", "p", "o"], "left_anti").write.mode("overwrite").parquet(self._place(batch_id))
        self.wide, self.versions = True, {}
        return self._read([batch_id]).select("s", "p", "o")

    def _place(self, batch_id: int) -> str:
        return f"{self.path}/version={batch_id}"

    def put(self, batch_id: int, new: Rows) -> None:
        """Makes these the new triples of a version, in memory and in its table; later versions go."""
        self.versions = {b: v for b, v in self.versions.items() if b < batch_id} | ({batch_id: new} if new else {})
        if self.path:
            place = self._place(batch_id)
            if new:
                local(self.spark, sorted(new), _FIELDS).coalesce(1).write.mode("overwrite").parquet(place)
            elif file_system(self.spark, place)[0].exists(file_system(self.spark, place)[1]):
                delete(self.spark, place)

    def current(self) -> DataFrame:
        return self.table()

    def latest_delta(self) -> DataFrame:
        return local(self.spark, sorted(self.versions[max(self.versions)]) if self.versions else [], _FIELDS)

    def at(self, batch_id: int) -> DataFrame:
        return self.table(batch_id + 1)

    def validity(self) -> DataFrame:
        """s, p, o, version, valid_from of every known triple; a triple never ends."""
        rows = [(*r, b, b) for b, v in sorted(self.versions.items()) for r in sorted(v)]
        return local(self.spark, rows, f"{_FIELDS}, version bigint, valid_from bigint").select("s", "p", "o", "version", F.col("valid_from"))
