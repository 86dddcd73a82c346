"""How answers and their oracles show times: as text, for open ends lie beyond what some clients can hold."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TIMES = ("sys_from", "sys_to", "hired", "span_start", "at_", "value_at")


def shown(query):
    def run(spark, sf_dir) -> DataFrame:
        df = query(spark, sf_dir)
        return df.withColumns({c: F.col(c).cast("string") for c, kind in df.dtypes if kind in ("timestamp_ntz", "timestamp", "date")})

    return run


def _listed(head: str) -> list[str]:
    """The items of a select list, split at commas outside parentheses."""
    out, depth = [""], 0
    for c in head:
        depth += (c == "(") - (c == ")")
        if c == "," and not depth:
            out.append("")
        else:
            out[-1] += c
    return out


def times_of(sql: str) -> list[str]:
    """The known time columns that the last select lists, or that a list of values is named with."""
    last = sql[max(sql.rfind("\nselect"), 0) :]
    items = _listed(last.split(" from ")[0])
    if m := re.search(r"\bt\(([^)]*)\)\s*$", last):
        items += m[1].split(",")
    names = {re.split(r"[\s.]", x.strip())[-1] for x in items}
    return [c for c in TIMES if c in names]


def same(sql: str) -> str:
    times = times_of(sql.rstrip())
    return f"select * replace ({', '.join(f'cast({c} as varchar) as {c}' for c in times)}) from ({sql})" if times else sql
