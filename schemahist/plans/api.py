"""Fluent questions: at(archive, 5).table("acct").select("pay").during(...)."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame

from schemahist.plans import ir, rewrite
from schemahist.sources.archive import Archive


@dataclass(frozen=True)
class TemporalQuery:
    archive: Archive
    version: int
    name: str = ""
    columns: tuple[str, ...] = ()
    tests: tuple[tuple[str, object], ...] = ()
    time: ir.TimeSpec = ir.TimeSpec("current")
    options: rewrite.Options = field(default_factory=rewrite.Options)

    def table(self, name: str) -> TemporalQuery:
        if name not in self.archive.history.version(self.version).tables:
            raise ValueError(f"version {self.version} has no table {name}")
        return replace(self, name=name)

    def select(self, *columns: str) -> TemporalQuery:
        known = ("@key", *self.archive.history.version(self.version).tables[self.name])
        wrong = [c for c in columns if c not in known]
        if wrong:
            raise ValueError(f"version {self.version} of {self.name} has no columns {wrong}")
        return replace(self, columns=columns)

    def where(self, column: str, op: str, value: object) -> TemporalQuery:
        return replace(self, tests=(*self.tests, (column, ir.Cmp(op, ir.Col("value"), ir.Lit(value)))))

    def as_of(self, moment: str) -> TemporalQuery:
        return replace(self, time=ir.TimeSpec("point", moment))

    def during(self, start: str, end: str, clip: bool = True) -> TemporalQuery:
        if not start < end:
            raise ValueError("a window must end after it starts")
        return replace(self, time=ir.TimeSpec("window", start, end), options=replace(self.options, clip=clip))

    def history(self) -> TemporalQuery:
        return replace(self, time=ir.TimeSpec("history"))

    def current(self) -> TemporalQuery:
        return replace(self, time=ir.TimeSpec("current"))

    def using(self, **options) -> TemporalQuery:
        return replace(self, options=replace(self.options, **options))

    def plan(self) -> rewrite.Plan:
        return rewrite.plan(ir.Query(self.name, self.columns, self.version, self.time, self.tests), self.archive.history, self.options)

    def to_df(self) -> DataFrame:
        return self.plan().to_df(self.archive)


def at(archive: Archive, version: int | None = None) -> TemporalQuery:
    return TemporalQuery(archive, version or archive.history.head)
