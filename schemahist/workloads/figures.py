"""Measures as queries: scaling over sizes, answer volume against input, storage overhead, planning of many tables."""

from __future__ import annotations

import os
import re
import time

from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import tjoin
from schemahist.sources import storage
from schemahist.workloads import asked, measure

SIZES = ("0.001", "0.01", "0.1")
METHODS = ("w08", "w08_scan", "w10", "w10_scan")


def scaling(spark, sf):
    """method, size, seconds (mean of three runs) and the slope of log time over log size, over all sizes that lie beside sf."""
    root, rows = re.sub(r"sf[0-9.]+/?$", "", str(sf)), []
    sizes = [s for s in SIZES if os.path.isdir(f"{root}sf{s}")] or [str(sf)]
    for name in METHODS:
        found = []
        for s in sizes:
            folder = f"{root}sf{s}" if len(sizes) > 1 else str(sf)
            measure.run(asked.QUERIES[name](spark, folder))  # the store is built first
            found.append(measure.timed(lambda n=name, d=folder: asked.QUERIES[n](spark, d), 3).mean)
        slope = measure.scaling([float(s) for s in sizes], found) if len(sizes) > 1 else None
        rows += [(name, s, t, slope) for s, t in zip(sizes, found)]
    return spark.createDataFrame(rows, "method string, size string, seconds double, slope double")


def volume(spark, sf):
    """Rows of the answer that is largest against its input, and of the ledger it is made from."""
    out, stored = measure.volume(asked.w12(spark, sf)), measure.volume(asked._depts(spark, sf).select("key", "deptno", "sys_from", "sys_to"))
    return out.select(F.lit("answer").alias("what"), "n_rows").unionByName(stored.select(F.lit("ledger").alias("what"), "n_rows"))


def overhead(spark, sf):
    """relation, attribute, overhead of the chain columns: chained over plain bytes, less one."""
    rows = asked.w20(spark, sf).collect()  # one row for each ledger
    return spark.createDataFrame([(r["relation"], r["attribute"], measure.storage_overhead(r["plain_bytes"], r["chained_bytes"])) for r in rows], "relation string, attribute string, overhead double")


def many_tables(spark, sf):
    """Pairs that an aligned join needs where one side has a table for each day of orders and the other one for each day of
    shipping; milliseconds of planning are shown by many_tables_ms."""
    left, right = _by_day(spark, sf)
    plan = tjoin.plan_pairs(left, right)
    return spark.createDataFrame([(len(left), len(right), len(plan.pairs), plan.possible, plan.monotonic)], "n_left int, n_right int, n_pairs int, n_possible long, monotonic boolean")


def many_tables_ms(spark, sf, sizes: tuple[int, ...] = (100, 200, 400, 800)):
    """The same for the first tables of either side, and for all."""
    sides, rows = _by_day(spark, sf), []
    whole = max(map(len, sides))
    for n in [*(x for x in sizes if x < whole), whole]:
        left, right = (x[:n] for x in sides)
        began = time.perf_counter()
        plan = tjoin.plan_pairs(left, right)
        rows.append((n, len(plan.pairs), 1000 * (time.perf_counter() - began)))
    return spark.createDataFrame(rows, "n int, n_pairs int, ms double")


def _by_day(spark, sf) -> tuple[list[tjoin.Lifetime], list[tjoin.Lifetime]]:
    """Lifetimes of tables that begin on the days of orders and of shipping; as many as the calendar of the data has days."""

    def side(table, column):
        days = [str(r[0]) for r in storage.table(spark, sf, table).select(column).filter(F.col(column).isNotNull()).distinct().orderBy(column).collect()]
        return [tjoin.Lifetime(f"{table}@{s}", s, e) for s, e in zip(days, [*days[1:], iv.OPEN])]

    return side("orders", "o_orderdate"), side("lineitem", "l_shipdate")


def _lifetimes(n: int) -> tuple[list[tjoin.Lifetime], list[tjoin.Lifetime]]:
    side = lambda shift: [tjoin.Lifetime(f"t{i}", f"{2 * i + shift:06}", f"{2 * i + 2 + shift:06}") for i in range(n)]
    return side(0), side(1)


QUERIES = {"m_scaling": scaling, "m_answer_volume": volume, "m_storage_overhead": overhead, "m_many_tables": many_tables, "m_many_tables_ms": many_tables_ms}

_days = lambda table, c: f"select {c} as f, coalesce(lead({c}) over (order by {c}), timestamp '9999-12-31') as e from (select distinct {c} from {table} where {c} is not null)"

ORACLES = {
    "m_answer_volume": asked.ask(f"select 'answer' as what, (select count(*) from ({asked.PLAIN_W12})) as n_rows union all select 'ledger', count(*) from dept"),
    "m_many_tables": f"with l as ({_days('orders', 'o_orderdate')}), r as ({_days('lineitem', 'l_shipdate')}) select (select count(*) from l)::int as n_left, (select count(*) from r)::int as n_right, (select count(*) from l join r on l.f < r.e and r.f < l.e)::int as n_pairs, (select count(*) from l) * (select count(*) from r) as n_possible, true as monotonic",
}
