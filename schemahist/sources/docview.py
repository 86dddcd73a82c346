"""Histories as nested documents: one element per key, its columns as arrays of stamped values."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv

NODE = "array<struct<v:{},ts:timestamp_ntz,te:timestamp_ntz>>"


def publish(key_ledger: DataFrame, columns: dict[str, DataFrame]) -> DataFrame:
    """key, ts, te and one array of (v, ts, te) per column; all columns of a key meet in one exchange."""
    node = lambda df: F.struct(F.col("value").alias("v"), F.col("sys_from").alias("ts"), F.col("sys_to").alias("te"))
    slot = lambda own, name, df: node(df) if own == name else F.lit(None).cast(f"struct<v:{columns[name].schema['value'].dataType.simpleString()},ts:timestamp_ntz,te:timestamp_ntz>")
    rows = [x.select("key", F.lit(None).cast("timestamp_ntz").alias("ts"), F.lit(None).cast("timestamp_ntz").alias("te"), *[slot(own, n, x).alias(n) for n in columns]) for own, x in columns.items()]
    rows.append(key_ledger.select("key", F.col("sys_from").alias("ts"), F.col("sys_to").alias("te"), *[slot(None, n, None).alias(n) for n in columns]))
    every = reduce(DataFrame.unionByName, rows)
    arrays = [F.array_sort(F.collect_list(n), lambda a, b: F.when(a["ts"] < b["ts"], -1).when(a["ts"] > b["ts"], 1).otherwise(0)).alias(n) for n in columns]
    return every.groupBy("key").agg(F.min("ts").alias("ts"), F.max("te").alias("te"), *arrays).filter("ts is not null")


def shred(document: DataFrame, column: str) -> DataFrame:
    """Attribute ledger of a column of the documents."""
    return document.select("key", F.explode(column).alias("n")).select("key", F.col("n.v").alias("value"), F.col("n.ts").alias("sys_from"), F.col("n.te").alias("sys_to"))


def slot(column: str) -> str:
    """The name of a column's array in a branch."""
    return "key_ledger" if column == "@key" else column


def _branches(archive, tables: list[tuple[int, str, tuple[str, ...]]], key: str | None = None) -> DataFrame:
    out = []
    for version, table, columns in tables:
        doc = publish(archive.logical(table, "@key", version), {slot(c): archive.logical(table, c, version) for c in columns})
        branch = F.struct(F.lit(version).alias("version"), F.lit(table).alias("relation"), F.to_json(F.struct(*map(slot, columns))).alias("columns"))
        out.append(doc.select(F.col("key").cast(key) if key else "key", branch.alias("branch")))
    return reduce(DataFrame.unionByName, out).groupBy("key").agg(F.array_sort(F.collect_list("branch")).alias("branches"))


def multi(archive, tables: dict[int, tuple[str, tuple[str, ...]]]) -> DataFrame:
    """Documents with a branch for each schema version: key, version, and the columns of its table as arrays."""
    return _branches(archive, [(version, *own) for version, own in tables.items()])


def every_version(archive) -> DataFrame:
    """The same with all tables and columns of all versions and their key ledgers; keys, which differ in type, are text."""
    tables = [(v.id, t, ("@key", *columns)) for v in archive.history.versions for t, columns in v.tables.items()]
    return _branches(archive, tables, "string")


def to_text(document: DataFrame, fmt: str = "json") -> DataFrame:
    """key and the document as JSON or XML text."""
    render = {"json": F.to_json, "xml": F.to_xml}[fmt]
    return document.select("key", render(F.struct(*document.columns)).alias("document"))


def from_text(texts: DataFrame, schema: str, fmt: str = "json") -> DataFrame:
    parse = {"json": F.from_json, "xml": F.from_xml}[fmt]
    return texts.select(parse("document", schema).alias("d")).select("d.*")


def holds(node: Column, t: Column) -> Column:
    return (node["ts"] <= t) & (node["te"] > t)


def value_at(column: str, t: Column) -> Column:
    """The value of a column of the document in force at t."""
    return F.element_at(F.transform(F.filter(column, lambda n: holds(n, t)), lambda n: n["v"]), 1)


def snapshot(document: DataFrame, columns: list[str], moment: str | None = None) -> DataFrame:
    """Wide rows at a moment, or of what still holds, by higher-order functions on the documents alone."""
    if moment:
        t = iv.at(moment)
        rows = document.filter((F.col("ts") <= t) & (F.col("te") > t))
        return rows.select("key", *[F.try_element_at(F.transform(F.filter(c, lambda n: holds(n, t)), lambda n: n["v"]), F.lit(1)).alias(c) for c in columns])
    rows = document.filter(F.col("te") == iv.open_end())
    return rows.select("key", *[F.try_element_at(F.transform(F.filter(c, lambda n: n["te"] == iv.open_end()), lambda n: n["v"]), F.lit(1)).alias(c) for c in columns])
