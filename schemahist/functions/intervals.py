"""Right-open transaction-time intervals as Column expressions; plain comparisons, so scans can skip by them."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The end of whatever still holds; never null.
OPEN = "9999-12-31 00:00:00"


def at(moment: str) -> Column:
    return F.lit(moment).cast("timestamp_ntz")


def open_end() -> Column:
    return at(OPEN)


def _c(x: str | Column) -> Column:
    return F.col(x) if isinstance(x, str) else x


def contains_point(t: Column, start: str | Column = "sys_from", end: str | Column = "sys_to") -> Column:
    return (_c(start) <= t) & (_c(end) > t)


def overlaps_window(w0: Column, w1: Column, start: str | Column = "sys_from", end: str | Column = "sys_to") -> Column:
    return (_c(start) < w1) & (_c(end) > w0)


def overlaps(a0, a1, b0, b1) -> Column:
    return (_c(a0) < _c(b1)) & (_c(b0) < _c(a1))


def clipped(w0: Column, w1: Column, start: str | Column = "sys_from", end: str | Column = "sys_to") -> tuple[Column, Column]:
    return F.greatest(_c(start), w0), F.least(_c(end), w1)


def days(start: str | Column = "sys_from", end: str | Column = "sys_to", horizon: Column | None = None) -> Column:
    """Length in days; open ends count up to the horizon."""
    until = _c(end) if horizon is None else F.least(_c(end), horizon)
    return F.datediff(until, _c(start))


def months_at_least(n: int, start: Column, end: Column) -> Column:
    """Whether n calendar months fit between the two, by the calendar and not by days."""
    return F.add_months(start.cast("date"), n) <= end.cast("date")


def allen(a0, a1, b0, b1) -> dict[str, Column]:
    """The thirteen relations of [a0, a1) to [b0, b1); exactly one holds for proper intervals."""
    a0, a1, b0, b1 = map(_c, (a0, a1, b0, b1))
    direct = {
        "before": lambda p, q, r, s: q < r,
        "meets": lambda p, q, r, s: q == r,
        "overlaps": lambda p, q, r, s: (p < r) & (r < q) & (q < s),
        "starts": lambda p, q, r, s: (p == r) & (q < s),
        "during": lambda p, q, r, s: (p > r) & (q < s),
        "finishes": lambda p, q, r, s: (q == s) & (p > r),
    }
    inverse = {"before": "after", "meets": "met_by", "overlaps": "overlapped_by", "starts": "started_by", "during": "contains", "finishes": "finished_by"}
    out = {name: f(a0, a1, b0, b1) for name, f in direct.items()}
    out |= {inverse[name]: f(b0, b1, a0, a1) for name, f in direct.items()}
    return out | {"equals": (a0 == b0) & (a1 == b1)}


def relation(a0, a1, b0, b1) -> Column:
    """Name of the relation that holds."""
    out = F.lit(None).cast("string")
    for name, holds in allen(a0, a1, b0, b1).items():
        out = F.when(holds, name).otherwise(out)
    return out
