"""Schema versions, the steps between them, and where the ledgers of each version are stored."""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.plans import steps as st

CUTS = ("every_version", "touched_table", "touched_attribute")


@dataclass(frozen=True)
class SchemaVersion:
    id: int
    start: str
    end: str
    tables: dict[str, tuple[str, ...]]
    #: the steps that led into this version
    steps: tuple[st.Step, ...] = ()


class History:
    """A chain of schema versions. cut says which ledgers a version boundary cuts: all, those of the tables that its steps
    touch, or only the attributes that these change."""

    def __init__(self, versions: list[SchemaVersion], cut: str = "touched_table"):
        if cut not in CUTS:
            raise ValueError(f"cut must be one of {CUTS}")
        self.versions, self.cut = versions, cut
        self._starts = [v.start for v in versions]

    @classmethod
    def build(cls, tables: dict[str, tuple[str, ...]], start: str, changes: list[tuple[str, tuple[st.Step, ...]]], cut: str = "touched_table") -> History:
        versions, begin, steps = [], start, ()
        for boundary, following in [*changes, (iv.OPEN, ())]:
            if versions:
                for s in steps:
                    tables = s.schema(tables)
            versions.append(SchemaVersion(len(versions) + 1, begin, boundary, dict(tables), tuple(steps)))
            begin, steps = boundary, following
        return cls(versions, cut)

    def evolve(self, steps: tuple[st.Step, ...], boundary: str) -> History:
        """The chain with one more version from boundary on; the steps must apply to the newest schema."""
        head = self.versions[-1]
        if not head.start < boundary < head.end:
            raise ValueError(f"a new version must begin inside the newest one, after {head.start}")
        tables = head.tables
        for s in steps:
            missing = [t for t in s.touched() if t not in tables and t not in s.schema(tables)]
            if missing:
                raise ValueError(f"{s} touches unknown tables {missing}")
            tables = s.schema(tables)
        closed = SchemaVersion(head.id, head.start, boundary, head.tables, head.steps)
        return History([*self.versions[:-1], closed, SchemaVersion(head.id + 1, boundary, head.end, dict(tables), tuple(steps))], self.cut)

    def version(self, k: int) -> SchemaVersion:
        return self.versions[k - 1]

    @property
    def head(self) -> int:
        return len(self.versions)

    def at(self, moment: str) -> int:
        """The version in force at a moment, by bisection."""
        return max(1, bisect_right(self._starts, moment))

    @property
    def periods(self) -> list[tuple[int, str, str]]:
        return [(v.id, v.start, v.end) for v in self.versions]

    @cached_property
    def _touched(self) -> list[set[str]]:
        return [st.splitting(v.steps) for v in self.versions]

    def has(self, table: str, column: str, k: int) -> bool:
        v = self.version(k).tables
        return table in v and (column == st.KEY or column in v[table])

    def cuts_at(self, table: str, column: str, k: int) -> bool:
        """Whether the ledger of this column gets pieces of its own from version k on."""
        if k == 1 or not self.has(table, column, k - 1) or self.cut == "every_version":
            return True
        if self.cut == "touched_table":
            return table in self._touched[k - 1]
        return any(s.touches(table, column) for s in self.version(k).steps)

    def physical(self, table: str, column: str, k: int) -> int:
        """The version under which the rows that hold in version k are stored."""
        while not self.cuts_at(table, column, k):
            k -= 1
        return k

    def lifetime(self, table: str, column: str, stored: int) -> tuple[str, str]:
        """The period in which the pieces stored under a version lie."""
        k = stored
        while k < self.head and self.has(table, column, k + 1) and not self.cuts_at(table, column, k + 1):
            k += 1
        return self.version(stored).start, self.version(k).end

    def stored(self) -> list[tuple[str, str, int]]:
        """Every stored ledger: table, column, version."""
        return [(t, c, v.id) for v in self.versions for t, columns in v.tables.items() for c in (st.KEY, *columns) if self.cuts_at(t, c, v.id)]

    def registry(self, spark: SparkSession) -> DataFrame:
        """relation, version, sys_from, sys_to of every table of every version; a few rows."""
        rows = [(t, v.id, v.start, v.end) for v in self.versions for t in v.tables]
        made = spark.createDataFrame(rows, "relation string, version int, f string, t string")
        return made.select("relation", "version", F.col("f").cast("timestamp_ntz").alias("sys_from"), F.col("t").cast("timestamp_ntz").alias("sys_to"))
