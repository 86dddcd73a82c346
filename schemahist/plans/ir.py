"""Query and predicate trees that exist before any DataFrame does; all nodes are frozen and every rewrite is pure."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv

# ---- predicates -----------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Col:
    name: str


@dataclass(frozen=True)
class Lit:
    value: object
    moment: bool = False


@dataclass(frozen=True)
class Max:
    args: tuple


@dataclass(frozen=True)
class Min:
    args: tuple


@dataclass(frozen=True)
class Case:
    """then where the comparison holds, other elsewhere."""

    when: Cmp
    then: object
    other: object


@dataclass(frozen=True)
class Cmp:
    op: str
    left: object
    right: object


@dataclass(frozen=True)
class And:
    args: tuple


@dataclass(frozen=True)
class Or:
    args: tuple


@dataclass(frozen=True)
class Not:
    arg: object


TRUE, FALSE = And(()), Or(())
_MIRROR = {"<": ">", "<=": ">=", ">": "<", ">=": "<=", "=": "=", "<>": "<>"}
_OPPOSITE = {"<": ">=", "<=": ">", ">": "<=", ">=": "<", "=": "<>", "<>": "="}


def to_column(e) -> Column:
    match e:
        case Col(name):
            return F.col(name)
        case Lit(value, moment):
            return iv.at(value) if moment else F.lit(value)
        case Max(args):
            return F.greatest(*map(to_column, args))
        case Min(args):
            return F.least(*map(to_column, args))
        case Case(when, then, other):
            return F.when(to_column(when), to_column(then)).otherwise(to_column(other))
        case Cmp(op, a, b):
            x, y = to_column(a), to_column(b)
            return {"<": x < y, "<=": x <= y, ">": x > y, ">=": x >= y, "=": x == y, "<>": x != y}[op]
        case And(args):
            out = F.lit(True)
            for a in args:
                out = out & to_column(a)
            return out
        case Or(args):
            out = F.lit(False)
            for a in args:
                out = out | to_column(a)
            return out
        case Not(arg):
            return ~to_column(arg)
    raise TypeError(f"not a predicate: {e!r}")


# ---- ledger expressions: where the rows of one attribute, asked on one version, come from in another -----------


@dataclass(frozen=True)
class Scan:
    """The ledger of a column of a table, as stored under a version; column "@key" is the key ledger."""

    table: str
    column: str
    version: int


@dataclass(frozen=True)
class Union:
    parts: tuple
    disjoint: bool = True


@dataclass(frozen=True)
class ValueJoin:
    """key -> value of left, looked up as the key of right while both hold: key -> value of right."""

    left: object
    right: object


@dataclass(frozen=True)
class Lookup:
    """Values translated by a small static map, by name."""

    source: object
    mapping: str


@dataclass(frozen=True)
class Apply:
    """Values by a named function."""

    source: object
    function: str


@dataclass(frozen=True)
class Constant:
    """One value for as long as the key lives."""

    keys: object
    value: object


@dataclass(frozen=True)
class Within:
    """Rows of source while, or unless, the condition's value satisfies a named test; unknown counts as unless."""

    source: object
    condition: object
    test: str
    keep: bool


@dataclass(frozen=True)
class Nothing:
    """No rows: the column did not exist yet."""


def scans(e) -> list[Scan]:
    match e:
        case Scan():
            return [e]
        case Union(parts):
            return [s for p in parts for s in scans(p)]
        case ValueJoin(a, b) | Within(a, b):
            return scans(a) + scans(b)
        case Lookup(s) | Apply(s) | Constant(s):
            return scans(s)
    return []


def rebuild(e, leaf: Callable[[Scan], object]):
    """The tree with every scan replaced; parts without rows vanish together with what needs them."""
    match e:
        case Scan():
            return leaf(e)
        case Union(parts, disjoint):
            kept = tuple(p for p in (rebuild(x, leaf) for x in parts) if not isinstance(p, Nothing))
            return Nothing() if not kept else kept[0] if len(kept) == 1 else Union(kept, disjoint)
        case ValueJoin(a, b):
            x, y = rebuild(a, leaf), rebuild(b, leaf)
            return Nothing() if isinstance(x, Nothing) or isinstance(y, Nothing) else ValueJoin(x, y)
        case Lookup(s, mapping):
            x = rebuild(s, leaf)
            return x if isinstance(x, Nothing) else Lookup(x, mapping)
        case Apply(s, function):
            x = rebuild(s, leaf)
            return x if isinstance(x, Nothing) else Apply(x, function)
        case Constant(s, value):
            x = rebuild(s, leaf)
            return x if isinstance(x, Nothing) else Constant(x, value)
        case Within(s, c, test, keep):
            x = rebuild(s, leaf)
            return x if isinstance(x, Nothing) else Within(x, rebuild(c, leaf), test, keep)
    return e


def needs_residual(e) -> bool:
    """Whether tips of this expression may still overlap or touch: a union of parts that share keys, or a join whose
    other side need not tell values apart."""
    match e:
        case Union(parts, disjoint):
            return not disjoint or any(map(needs_residual, parts))
        case ValueJoin(a, b):
            return needs_residual(a) or needs_residual(b)
        case Within():  # its parts are cut where the condition changes
            return True
        case Lookup(s) | Apply(s) | Constant(s):
            return needs_residual(s)
    return False


# ---- time and queries -------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class TimeSpec:
    """point: one moment; window: [start, end); history: all; current: what still holds."""

    kind: str
    start: str | None = None
    end: str | None = None

    def reaches(self, start: str, end: str) -> bool:
        if self.kind == "point":
            return start <= self.start < end
        if self.kind == "window":
            return start < self.end and self.start < end
        return self.kind == "history" or end >= iv.OPEN[: len(end)]

    def predicate(self):
        """The condition on a piece's own stamps."""
        f, t = Col("sys_from"), Col("sys_to")
        if self.kind == "point":
            return And((Cmp("<=", f, Lit(self.start, True)), Cmp(">", t, Lit(self.start, True))))
        if self.kind == "window":
            return And((Cmp("<", f, Lit(self.end, True)), Cmp(">", t, Lit(self.start, True))))
        if self.kind == "current":
            return Cmp("=", t, Lit(iv.OPEN, True))
        return TRUE


@dataclass(frozen=True)
class Query:
    """Columns of one table, asked on one version; where: (column, predicate over Col("value")) pairs."""

    table: str
    columns: tuple[str, ...]
    version: int
    time: TimeSpec
    where: tuple[tuple[str, object], ...] = ()
