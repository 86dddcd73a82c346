"""Reports over histories: how many at a time, weighted means, set operations on intervals, longest stays."""

from __future__ import annotations


from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import coalesce, tjoin

SPAN = ["sys_from", "sys_to"]


def count_over_time(ledger: DataFrame, by: list[str]) -> DataFrame:
    """How many rows hold at each time, per by, as intervals of constant count; changes are summed before any ordering."""
    ups = ledger.select(*by, F.col("sys_from").alias("t"), F.lit(1).alias("d"))
    downs = ledger.select(*by, F.col("sys_to").alias("t"), F.lit(-1).alias("d"))
    change = ups.unionByName(downs).groupBy(*by, "t").agg(F.sum("d").alias("d")).filter("d <> 0")
    w = W.partitionBy(*by).orderBy("t")
    level = change.select(*by, F.col("t").alias("sys_from"), F.lead("t").over(w).alias("sys_to"), F.sum("d").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("n"))
    return level.filter("sys_to is not null and n > 0")


def weighted_mean(ledger: DataFrame, by: list[str], start: str, end: str) -> DataFrame:
    """Mean of a numeric value inside a window, weighted by days; exact sums of whole numbers first."""
    a, b = iv.at(start), iv.at(end)
    inside = ledger.filter(iv.overlaps_window(a, b))
    s, e = iv.clipped(a, b)
    days = F.datediff(e, s).cast("long")
    return inside.groupBy(*by).agg(F.sum(days * F.col("value")).alias("value_days"), F.sum(days).alias("days"))


def per_calendar(ledger: DataFrame, unit: str, first: str, last: str) -> DataFrame:
    """How many rows touch each calendar span between two times."""
    a, b = iv.at(first), iv.at(last)
    s, e = iv.clipped(a, b)
    rows = ledger.filter(iv.overlaps_window(a, b)).select(s.alias("s"), (e - F.expr("interval 1 microsecond")).alias("e"))
    starts = F.sequence(F.date_trunc(unit, "s").cast("timestamp_ntz"), F.date_trunc(unit, "e").cast("timestamp_ntz"), F.expr(f"interval 1 {unit}"))
    return rows.select(F.explode(starts).alias("span_start")).groupBy("span_start").agg(F.count(F.lit(1)).alias("n"))


def longest(ledger: DataFrame, by: list[str], n: int, horizon: str) -> DataFrame:
    """The n longest stays per by, ties by key; open ends count up to the horizon."""
    days = iv.days(horizon=iv.at(horizon))
    w = W.partitionBy(*by).orderBy(F.col("days").desc(), "key", "sys_from")
    return ledger.withColumn("days", days).withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= n).select(*by, "key", "days", "rank")


def union(a: DataFrame, b: DataFrame, by: list[str]) -> DataFrame:
    """When either history holds."""
    return coalesce.scan(a.select(*by, *SPAN).unionByName(b.select(*by, *SPAN)), by)


def intersect(a: DataFrame, b: DataFrame, by: list[str]) -> DataFrame:
    """When both hold."""
    return coalesce.scan(tjoin.overlap(coalesce.scan(a, by), coalesce.scan(b, by), by), by)


def subtract(a: DataFrame, b: DataFrame, by: list[str]) -> DataFrame:
    """When the first holds and the second does not."""
    return tjoin._gaps(coalesce.scan(a, by), b, by)


def change_rate(log: DataFrame, at: str, unit: str) -> DataFrame:
    return log.groupBy(F.date_trunc(unit, at).cast("timestamp_ntz").alias("span_start")).agg(F.count(F.lit(1)).alias("n"))


