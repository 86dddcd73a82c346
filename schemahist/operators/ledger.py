"""Attribute ledgers: one narrow interval-stamped table per attribute (key, value, sys_from, sys_to)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv

STAMPS = ["sys_from", "sys_to"]


def key_life(log: DataFrame, keys: list[str], born: str, gone: Column | None = None) -> DataFrame:
    """Key ledger of a log: from the first record of a key to gone (an aggregate expression), or open."""
    return log.groupBy(*keys).agg(F.min(born).alias("sys_from"), (iv.open_end() if gone is None else gone).alias("sys_to"))


def from_changes(log: DataFrame, keys: list[str], at: str, value: str, ties: list[Column] | None = None, life: DataFrame | None = None) -> DataFrame:
    """Attribute ledger of a change log: of several changes at one time the last by ties counts, changes to an equal value
    are dropped, and each value ends at the next change or with its key.

    One exchange by key; the key ledger, where given, joins on the same partitioning.
    """
    w = W.partitionBy(*keys).orderBy(at)
    if ties:
        last = W.partitionBy(*keys, at).orderBy(*[t.desc() for t in ties])
        log = log.withColumn("_r", F.row_number().over(last)).filter("_r = 1")
    log = log.select(*keys, F.col(at).alias("sys_from"), F.col(value).alias("value"))
    w = W.partitionBy(*keys).orderBy("sys_from")
    kept = log.withColumn("_n", F.row_number().over(w)).withColumn("_p", F.lag("value").over(w))
    kept = kept.filter((F.col("_n") == 1) | ~F.col("value").eqNullSafe(F.col("_p")))
    closed = kept.withColumn("_t", F.lead("sys_from").over(w))
    if life is None:
        return closed.select(*keys, "value", "sys_from", F.coalesce("_t", iv.open_end()).alias("sys_to"))
    ends = life.select(*keys, F.col("sys_to").alias("_e"))
    return closed.join(ends, keys).select(*keys, "value", "sys_from", F.coalesce("_t", "_e").alias("sys_to"))


def snapshot(key_ledger: DataFrame, attributes: dict[str, DataFrame], keys: list[str], t: str) -> DataFrame:
    """The wide rows in force at t; keys without a value of some attribute keep null."""
    now = iv.contains_point(iv.at(t))
    rows = key_ledger.filter(now).select(*keys)
    for name, ledger in attributes.items():
        rows = rows.join(ledger.filter(now).select(*keys, F.col("value").alias(name)), keys, "left")
    return rows


def to_row_versions(key_ledger: DataFrame, attributes: dict[str, DataFrame], keys: list[str]) -> DataFrame:
    """Row versions: one wide row for each longest interval in which no attribute of a key changes.

    All attributes meet in one exchange by key: change points are united and the last value of each carried forward.
    """
    names = list(attributes)
    slots = lambda own: [F.when(F.lit(n == own), F.struct(F.col("value").alias("v"))).alias(n) if n == own else F.lit(None).cast(f"struct<v:{attributes[n].schema['value'].dataType.simpleString()}>").alias(n) for n in names]
    marks = [a.select(*keys, F.col("sys_from").alias("_t"), F.lit(None).cast("timestamp_ntz").alias("_e"), *slots(n)) for n, a in attributes.items()]
    marks.append(key_ledger.select(*keys, F.col("sys_from").alias("_t"), F.col("sys_to").alias("_e"), *slots(None)))
    every = reduce(DataFrame.unionByName, marks)
    at_point = every.groupBy(*keys, "_t").agg(F.max("_e").alias("_e"), *[F.first(n, ignorenulls=True).alias(n) for n in names])
    w = W.partitionBy(*keys).orderBy("_t").rowsBetween(W.unboundedPreceding, 0)
    carried = at_point.select(*keys, "_t", F.max("_e").over(w).alias("_e"), *[F.last(n, ignorenulls=True).over(w).getField("v").alias(n) for n in names])
    nxt = F.lead("_t").over(W.partitionBy(*keys).orderBy("_t"))
    return carried.select(*keys, *names, F.col("_t").alias("sys_from"), F.coalesce(nxt, F.col("_e")).alias("sys_to")).filter("sys_from < sys_to")


def from_row_versions(rows: DataFrame, keys: list[str], attribute: str) -> DataFrame:
    """Attribute ledger of a row-version table: project and merge what other attributes' changes cut."""
    from schemahist.operators import coalesce

    return coalesce.scan(rows.select(*keys, F.col(attribute).alias("value"), *STAMPS), [*keys, "value"])


def with_surrogate(df: DataFrame, natural: list[str], name: str = "surrogate") -> tuple[DataFrame, DataFrame]:
    """The rows with a hashed id for a natural key that may change, and the map; raises if two keys share an id."""
    key = F.xxhash64(*natural)
    mapping = df.select(*natural).distinct().select(key.alias(name), *natural)
    if not mapping.groupBy(name).count().filter("count > 1").isEmpty():
        raise ValueError(f"two natural keys of {natural} share a surrogate")
    return df.withColumn(name, key), mapping
