"""SQL with a system-time clause.

The clause stands at the end of a query: AS OF SYSTEM TIME t, FROM SYSTEM TIME a TO b, BETWEEN SYSTEM TIME a AND b, or
FOR ALL SYSTEM TIME. It is detached first; a body of one table with plain conditions becomes a ledger question, any other
body of a moment runs as Spark SQL over views of its tables at that moment.
"""

from __future__ import annotations

import re
from dataclasses import replace
from datetime import datetime, timedelta

from pyspark.sql import DataFrame

from schemahist.plans import api, ir
from schemahist.sources.archive import Archive


class ClauseError(ValueError):
    """A system-time clause that is malformed or out of place."""


_STAMP = r"(?:TIMESTAMP\s+|DATE\s+)?'([^']*)'"
_CLAUSES = (
    ("point", re.compile(rf"\bAS\s+OF\s+SYSTEM\s+TIME\s+{_STAMP}\s*;?\s*$", re.I)),
    ("range", re.compile(rf"\bFROM\s+SYSTEM\s+TIME\s+{_STAMP}\s+TO\s+{_STAMP}\s*;?\s*$", re.I)),
    ("closed", re.compile(rf"\bBETWEEN\s+SYSTEM\s+TIME\s+{_STAMP}\s+AND\s+{_STAMP}\s*;?\s*$", re.I)),
    ("history", re.compile(r"\bFOR\s+ALL\s+SYSTEM\s+TIME\s*;?\s*$", re.I)),
)
_BODY = re.compile(r"^\s*SELECT\s+(?P<columns>[\w@*,\s]+?)\s+FROM\s+(?P<table>\w+)(?:\s+WHERE\s+(?P<where>.+?))?\s*;?\s*$", re.I | re.S)
_TEST = re.compile(r"^\s*(\w+)\s*(<=|>=|<>|!=|=|<|>)\s*(?:'([^']*)'|(-?\d+)|(-?\d*\.\d+))\s*$")


def _moment(text: str) -> str:
    try:
        m = datetime.fromisoformat(text.strip())
    except ValueError as e:
        raise ClauseError(f"not a time: {text!r}") from e
    return text.strip() if len(text.strip()) == 10 else m.isoformat(sep=" ")


def split(text: str) -> tuple[str, ir.TimeSpec]:
    """The body and its time; without a clause the current state is asked."""
    for kind, pattern in _CLAUSES:
        if m := pattern.search(text):
            body, args = text[: m.start()], [_moment(g) for g in m.groups()]
            if re.search(r"\bSYSTEM\s+TIME\b", body, re.I):
                raise ClauseError("one system-time clause at the end of the query is allowed")
            match kind:
                case "point":
                    return body, ir.TimeSpec("point", args[0])
                case "history":
                    return body, ir.TimeSpec("history")
                case "closed":
                    args[1] = (datetime.fromisoformat(args[1]) + timedelta(microseconds=1)).isoformat(sep=" ")
            if not args[0] < args[1]:
                raise ClauseError("the range must end after it starts")
            return body, ir.TimeSpec("window", *args)
    if re.search(r"\bSYSTEM\s+TIME\b", text, re.I):
        raise ClauseError("malformed or misplaced system-time clause")
    return text, ir.TimeSpec("current")


def query(archive: Archive, text: str, version: int | None = None) -> DataFrame:
    body, time = split(text)
    asked = api.at(archive, version)
    tables = archive.history.version(asked.version).tables
    simple = _BODY.match(body)
    tests = [_TEST.match(x) for x in re.split(r"\s+AND\s+", simple["where"], flags=re.I)] if simple and simple["where"] else []
    if simple and simple["table"] in tables and all(tests):
        q = asked.table(simple["table"])
        names = [c.strip() for c in simple["columns"].split(",")]
        if names == ["*"]:
            names = ["key", *tables[simple["table"]]]
        q = q.select(*["@key" if c == "key" else c for c in names if c != "key" or len(names) > 1 or not tests])
        for m in tests:
            column, op, s, i, d = m.groups()
            q = q.where("@key" if column == "key" else column, "<>" if op == "!=" else op, s if s is not None else int(i) if i else float(d))
        out = replace(q, time=time).to_df()
        stamps = [c for c in ("sys_from", "sys_to") if c in out.columns]
        return out.select(*names, *stamps)
    if time.kind not in ("point", "current"):
        raise ClauseError("a range needs a body of one table with plain conditions")
    named = [t for t in tables if re.search(rf"\b{re.escape(t)}\b", body)]
    if not named:
        raise ClauseError(f"version {asked.version} has none of the query's tables")
    for t in named:
        replace(asked.table(t).select("@key", *tables[t]), time=time).to_df().createOrReplaceTempView(t)
    return archive.spark.sql(body.strip().rstrip(";"))
