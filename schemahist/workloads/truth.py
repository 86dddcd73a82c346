"""DuckDB SQL of the account archive's unfragmented histories, straight from the raw tables.

Shares nothing with the engine: every oracle starts from TRUTH and asks its question of whole, uncut ledgers.
"""

from __future__ import annotations

OPEN = "timestamp '9999-12-31'"
#: starts of the five schema versions
STARTS = ("1995-01-01", "1996-01-01", "1997-01-01", "1998-01-01", "1999-01-01")
PAY_POINTS = ["1995-01-01", *(f"{y}-{m}-01" for y in range(1995, 1999) for m in ("04", "10"))]

_points = ", ".join(f"(timestamp '{p}', timestamp '{q}')" for p, q in zip(PAY_POINTS, [*PAY_POINTS[1:], "1999-01-01"]))


def _ledger(name: str, changes: str) -> str:
    """A ledger from rows (acct, at_, v): equal neighbours merge, each value ends at the next change or with its key."""
    return f"""
{name}_c as ({changes}),
{name}_d as (select * from (select *, lag(v) over (partition by acct order by at_) as pv, row_number() over (partition by acct order by at_) as rn from {name}_c) where rn = 1 or v is distinct from pv),
{name} as (select x.acct, x.v as value, x.at_ as sys_from, coalesce(lead(x.at_) over (partition by x.acct order by x.at_), life.sys_to) as sys_to from {name}_d x join life on life.acct = x.acct)"""


TRUTH = f"""
with log as (select o_custkey as acct, o_orderkey as ok, o_orderdate as at_, o_orderpriority as prio, cast(round(o_totalprice) as bigint) as price
  from (select *, row_number() over (partition by o_custkey, o_orderdate order by o_orderkey desc) as r from orders) where r = 1),
life as (select acct, min(at_) as sys_from, case when max(at_) < timestamp '2000-01-01' then max(at_) + interval 365 day else {OPEN} end as sys_to from log group by acct),
seq as (select *, row_number() over (partition by acct order by at_) as i from log),
{_ledger("title", "select acct, at_, prio as v from seq where i = 1 or ok % 5 in (0, 1)")},
{_ledger("dept", "select acct, at_, cast((ok // 5) % 25 as bigint) as v from seq where i = 1 or ok % 5 = 0")},
hired as (select acct, sys_from as value, sys_from, sys_to from life),
points(pf, pt) as (values {_points}),
job as (select prio as title, arg_min(cast(round(o_totalprice) as bigint), o_orderkey) as value, pf as sys_from, pt as sys_to
  from (select o_orderpriority as prio, o_totalprice, o_orderkey, pf, pt from orders join points on o_orderdate >= pf and o_orderdate < pt) group by prio, pf, pt),
old_pay as (select t.acct, j.value, greatest(t.sys_from, j.sys_from) as sys_from, least(t.sys_to, j.sys_to) as sys_to
  from title t join job j on t.value = j.title and t.sys_from < j.sys_to and j.sys_from < t.sys_to),
{_ledger("new_pay", '''select acct, at_, price as v from log where at_ >= timestamp '1999-01-01'
  union all select o.acct, timestamp '1999-01-01', o.value from old_pay o join life l on l.acct = o.acct where o.sys_to = timestamp '1999-01-01' and l.sys_to > timestamp '1999-01-01'
    and not exists (select 1 from log where log.acct = o.acct and log.at_ = timestamp '1999-01-01')''')},
{_ledger("pay", "select acct, sys_from as at_, value as v from old_pay union all select acct, sys_from, value from new_pay")}
"""


def ask(select: str) -> str:
    return f"{TRUTH}\nselect {select.removeprefix('select ')}"
