"""From a question on one schema version to DataFrames over the ledgers of all versions that its time reaches."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import coalesce, tjoin
from schemahist.plans import ir, prune
from schemahist.plans import steps as st
from schemahist.plans.catalog import History
from schemahist.plans.mapping import Mapper


@dataclass(frozen=True)
class Options:
    #: none, constraints (lifetimes as conditions on scans), temporal (whole tables dropped by lifetime), all
    level: str = "all"
    #: none, tips, window_tips, scan, or None for the cheapest right one
    coalesce: str | None = None
    #: aligned or allpairs
    joins: str = "aligned"
    flag_rule: str = "end_aware"
    #: clip a window's answers to it
    clip: bool = True
    compose: bool = True


def versions_for(time: ir.TimeSpec, history: History, target: int) -> list[int]:
    """Versions up to the target whose period the time condition reaches."""
    if time.kind == "point":
        k = history.at(time.start)
        return [k] if k <= target else []
    return [v.id for v in history.versions[:target] if time.reaches(v.start, v.end)]


@dataclass(frozen=True)
class ColumnPlan:
    """Branches of one column, each a distinct expression over stored ledgers, newest first."""

    column: str
    branches: tuple
    #: when a joining step made the column, or later than all time
    join_at: str = iv.OPEN

    @property
    def scans(self) -> list[ir.Scan]:
        return list(dict.fromkeys(s for b in self.branches for s in ir.scans(b)))

    @property
    def joins(self) -> list[ir.ValueJoin]:
        return [b for b in self.branches if isinstance(b, ir.ValueJoin)]


@dataclass(frozen=True)
class Plan:
    query: ir.Query
    options: Options
    columns: tuple[ColumnPlan, ...]
    policy: str
    history: History

    @property
    def scans(self) -> list[ir.Scan]:
        return list(dict.fromkeys(s for c in self.columns for s in c.scans))

    def pair_plan(self, column: str) -> tjoin.PairPlan:
        """Which pairs of stored tables the joining branches of a column meet in."""
        own = next(c for c in self.columns if c.column == column)
        left = list(dict.fromkeys(s for j in own.joins for s in ir.scans(j.left)))
        right = list(dict.fromkeys(s for j in own.joins for s in ir.scans(j.right)))
        life = lambda s: tjoin.Lifetime(f"{s.table}.{s.column}@{s.version}", *self.history.lifetime(s.table, s.column, s.version))
        return tjoin.plan_pairs([life(s) for s in left], [life(s) for s in right], self.options.joins)

    @property
    def pair_count(self) -> int:
        return sum(len(self.pair_plan(c.column).pairs) for c in self.columns if c.joins)

    # ---- lowering

    def _leaf(self, archive, condition):
        """Reader of stored ledgers with the time condition, and with constraints the lifetime, on each scan."""
        # asked on an older version, history ends with it: what outlasts its end is cut there, and its tip
        until = self.history.version(self.query.version).end
        tips_only = self.policy == "tips" and until >= iv.OPEN[:10] and not any(c.joins for c in self.columns)

        def read(s: ir.Scan) -> DataFrame:
            rows = archive.ledger(s.table, s.column, s.version)
            if tips_only:
                rows = rows.filter("chain_end")
            if self.query.time.kind == "current" and s.table in archive.history.version(archive.history.head).tables:
                rows = rows.filter(F.col("seg") == "live") if "seg" in rows.columns else rows
            if self.options.level in ("constraints", "all"):
                rows = rows.filter(ir.to_column(prune.bounds_predicate(*self.history.lifetime(s.table, s.column, s.version))))
            if until < iv.OPEN[:10]:
                end = iv.at(until)
                rows = rows.filter(F.col("sys_from") < end).withColumn("chain_end", F.col("chain_end") | (F.col("sys_to") >= end)).withColumn("sys_to", F.least("sys_to", end))
            if condition is not None:
                rows = rows.filter(condition)
            return rows.select("key", "value", *st._STAMPS)

        return read

    def column(self, archive, name: str) -> DataFrame:
        """key, value, sys_from, sys_to of one column in the query's time, coalesced by the plan's policy."""
        own = next(c for c in self.columns if c.column == name)
        time = self.query.time
        if not own.branches:
            return archive.empty(self.query.table, name)
        # of pieces, tips may reach back into the time: only moments and windows by pieces can be pushed to the scans
        pushed = ir.to_column(time.predicate()) if self.policy in ("none", "window_tips") and time.kind != "history" else None
        read = self._leaf(archive, pushed)
        residual = ["key", "value"] if any(map(ir.needs_residual, own.branches)) else None
        if self.options.joins == "allpairs" and own.joins and self.policy in ("tips", "window_tips"):
            rows = self._allpairs(archive, own)
        else:
            parts = [self._branch(archive, b, read, own) for b in own.branches]
            match self.policy:
                case "none":
                    rows = coalesce.none(parts)
                case "tips":
                    rows = coalesce.tips(parts, residual)
                case "window_tips":
                    rows = coalesce.window_tips(parts, time.start, time.end, clip=False)
                    rows = coalesce.scan(rows, residual) if residual else rows
                case _:
                    rows = coalesce.scan(coalesce.united(parts), ["key", "value"])
        rows = rows.select("key", "value", "sys_from", "sys_to")
        if time.kind != "history":
            rows = rows.filter(ir.to_column(time.predicate()))
        if time.kind == "window" and self.options.clip:
            start, end = iv.clipped(iv.at(time.start), iv.at(time.end))
            rows = rows.select("key", "value", start.alias("sys_from"), end.alias("sys_to"))
        for column, test in self.query.where:
            if column in (name, st.KEY):  # a test of the key holds for every column's rows
                rows = rows.filter(ir.to_column(_of_key(test) if column == st.KEY else test))
        return rows

    def _branch(self, archive, e, read, own: ColumnPlan) -> DataFrame:
        rows = st.lower(e, read, self.options.flag_rule)
        if not isinstance(e, ir.ValueJoin) or self.policy not in ("tips", "window_tips"):
            return rows
        boundary, time = own.join_at, self.query.time
        if boundary >= iv.OPEN or (time.kind == "window" and time.end < boundary):
            return rows
        return tjoin.confirm_end(rows, self._continued(archive, boundary), ["key", "value"], boundary)

    def _continued(self, archive, boundary: str) -> DataFrame:
        """The column's own ledger right after a joining step: where joined chains go on."""
        k = self.history.at(boundary)
        column = next(c.column for c in self.columns if c.joins)
        rows = archive.ledger(self.query.table, column, self.history.physical(self.query.table, column, k))
        return rows.filter(F.col("sys_from") == iv.at(boundary)).select("key", "value", *st._STAMPS)

    def _allpairs(self, archive, own: ColumnPlan) -> DataFrame:
        boundary = own.join_at
        sealed = lambda s: archive.ledger(s.table, s.column, s.version).select("key", "value", *st._STAMPS).withColumn("chain_end", F.col("chain_end") | (F.col("sys_to") == iv.at(boundary)))
        left = [sealed(s).withColumnRenamed("value", "via") for s in dict.fromkeys(s for j in own.joins for s in ir.scans(j.left))]
        right = [sealed(s).withColumnRenamed("key", "via") for s in dict.fromkeys(s for j in own.joins for s in ir.scans(j.right))]
        chains = tjoin.tips_allpairs(left, right, ["via"]).select("key", "value", "sys_from", "sys_to")
        rest = [b for b in own.branches if not isinstance(b, ir.ValueJoin)]
        if boundary < iv.OPEN:
            on = self._continued(archive, boundary).filter(F.col("chain_from") < iv.at(boundary)).select("key", "value", F.col("chain_from").alias("sys_from"), iv.at(boundary).alias("sys_to"))
            chains = chains.join(on, ["key", "value", "sys_from", "sys_to"], "left_anti")
        if rest:
            chains = chains.unionByName(coalesce.tips([st.lower(b, self._leaf(archive, None)) for b in rest]).select(*chains.columns))
        return chains

    def to_df(self, archive) -> DataFrame:
        """key, the asked columns and, unless a moment was asked, the interval in which they all hold."""
        names = list(self.query.columns)
        moment = self.query.time.kind in ("point", "current")
        data = {c: self.column(archive, c) for c in dict.fromkeys([*names, *(c for c, _ in self.query.where)])}
        hidden = [c for c in data if c not in names]
        if moment:
            parts = {c: x.select("key", F.col("value").alias(c)) for c, x in data.items() if c != st.KEY}
            filtered = {c for c, _ in self.query.where}
            base = data[st.KEY].select("key") if st.KEY in data else None
            # filtered columns join first and inner; the others keep keys without a value
            order = sorted(parts, key=lambda c: c not in filtered)
            for c in order:
                base = parts[c] if base is None else base.join(parts[c], "key", "inner" if c in filtered else "left")
            return base.drop(*hidden).select("key", *[c for c in names if c != st.KEY])
        named = [x.select("key", F.col("value").alias(c), "sys_from", "sys_to") for c, x in data.items() if c != st.KEY]
        out = reduce(lambda a, b: tjoin.overlap(a, b, ["key"]), named) if named else data[st.KEY].select("key", "sys_from", "sys_to")
        return out.select("key", *[c for c in names if c != st.KEY], "sys_from", "sys_to")


def _of_key(test):
    return ir.Cmp(test.op, ir.Col("key"), test.right) if isinstance(test, ir.Cmp) and test.left == ir.Col("value") else test


def plan(query: ir.Query, history: History, options: Options | None = None, mapper: Mapper | None = None) -> Plan:
    options = options or Options()
    mapper = mapper or Mapper(history, options.compose)
    temporal = options.level in ("temporal", "all")
    reached = versions_for(query.time, history, query.version) if temporal else [v.id for v in history.versions[: query.version]]
    pred = query.time.predicate()
    policy = options.coalesce or prune.pick_coalesce(query.time, len(reached))
    if temporal and policy == "tips" and query.time.kind == "window":
        # a tip that reaches back into the window may lie in any later version
        reached = [v.id for v in history.versions[: query.version] if v.end > query.time.start]
    columns = []
    for column in dict.fromkeys([*query.columns, *(c for c, _ in query.where)]):
        branches: dict[object, None] = {}
        for k in sorted(reached, reverse=True):
            e = mapper.source(query.table, column, query.version, k)
            if temporal and policy in ("none", "window_tips"):
                e = prune.drop_impossible(e, pred, lambda s: history.lifetime(s.table, s.column, s.version))
            if not isinstance(e, ir.Nothing):
                branches.setdefault(e)
        joined = any(isinstance(e, ir.ValueJoin) for e in branches)
        own = (k for k in range(1, query.version + 1) if joined and isinstance(mapper.relative(query.table, column, query.version, k), ir.Scan))
        columns.append(ColumnPlan(column, tuple(branches), next((history.version(k).start for k in own), iv.OPEN)))
    return Plan(query, options, tuple(columns), policy, history)


def materialized(query: ir.Query, archive, upto: int | None = None) -> DataFrame:
    """Reference semantics: migrate each version's database forward step by step, unite, coalesce by scanning, and ask.

    For tests and as the baseline that migrates everything.
    """
    history, columns = archive.history, dict.fromkeys([*query.columns, *(c for c, _ in query.where)])
    found: dict[str, list[DataFrame]] = {c: [] for c in columns}
    for v in history.versions[: query.version]:
        db = {t: {c: archive.logical(t, c, v.id) for c in (st.KEY, *cols)} for t, cols in v.tables.items()}
        for later in history.versions[v.id : query.version]:
            for s in later.steps:
                db = s.forward(db)
        for c in columns:
            if query.table in db and db[query.table].get(c) is not None:
                found[c].append(db[query.table][c].select("key", "value", "sys_from", "sys_to"))
    whole = {c: coalesce.scan(coalesce.united(x), ["key", "value"]) for c, x in found.items()}
    return given(query, history, whole).to_df(archive)


@dataclass(frozen=True)
class GivenPlan(Plan):
    """A plan over columns whose coalesced histories are already there."""

    whole: dict = field(default_factory=dict)

    def column(self, archive, name: str) -> DataFrame:
        rows, time = self.whole[name], self.query.time
        if time.kind != "history":
            rows = rows.filter(ir.to_column(time.predicate()))
        if time.kind == "window" and self.options.clip:
            start, end = iv.clipped(iv.at(time.start), iv.at(time.end))
            rows = rows.select("key", "value", start.alias("sys_from"), end.alias("sys_to"))
        for c, test in self.query.where:
            if c in (name, st.KEY):
                rows = rows.filter(ir.to_column(_of_key(test) if c == st.KEY else test))
        return rows


def given(query: ir.Query, history: History, whole: dict[str, DataFrame], options: Options | None = None) -> GivenPlan:
    return GivenPlan(query, options or Options(), tuple(ColumnPlan(c, ()) for c in whole), "scan", history, whole)
