"""Coalescing: merging the pieces of equal value that schema changes, or projections, have cut."""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv

SPAN = ["sys_from", "sys_to"]


def scan(df: DataFrame, by: list[str], mode: str = "overlap", gap: Column | None = None) -> DataFrame:
    """Full coalescing by one ordered pass: rows of equal by whose intervals overlap or meet become one.

    mode "overlap" merges overlapping and adjacent intervals, "meet" only exactly adjacent ones; gap bridges holes up to an
    interval. One exchange and one sort: every window and the final aggregate use the same partitioning.
    """
    w = W.partitionBy(*by).orderBy("sys_from", "sys_to")
    reach = F.max("sys_to").over(w.rowsBetween(W.unboundedPreceding, -1))
    limit = reach if gap is None else reach + gap
    apart = (F.col("sys_from") != F.lag("sys_to").over(w)) if mode == "meet" else (F.col("sys_from") > limit)
    marked = df.select(*by, *SPAN, F.when(reach.isNull() | apart, 1).otherwise(0).alias("_new"))
    island = F.sum("_new").over(w.rowsBetween(W.unboundedPreceding, 0))
    merged = marked.withColumn("_island", island).groupBy(*by, "_island").agg(F.min("sys_from").alias("sys_from"), F.max("sys_to").alias("sys_to"))
    return merged.drop("_island")


def scan_sorted(df: DataFrame, by: list[str]) -> DataFrame:
    """The same in one streaming pass of each partition over sorted rows; no window buffers, one open interval at a time.

    Comes into its own where rows are already clustered and sorted by by and sys_from, when no sort is added.
    """
    rows = df.select(*by, *SPAN).repartition(*by).sortWithinPartitions(*by, *SPAN)
    names, n = rows.columns, len(by)

    def run(batches):
        held = None
        for batch in batches:
            out = []
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                key, (start, end) = row[:n], row[n:]
                if held and held[0] == key and start <= held[2]:
                    held = (key, held[1], max(held[2], end))
                else:
                    if held:
                        out.append((*held[0], held[1], held[2]))
                    held = (key, start, end)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), batch.schema.types)], names)
        if held:
            yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip((*held[0], held[1], held[2]), batch.schema.types)], names)

    return rows.mapInArrow(run, rows.schema)


def naive(df: DataFrame, by: list[str]) -> DataFrame:
    """Brute-force reference: starts that nothing covers, ends that nothing covers, matched; quadratic in each group."""
    rows = df.select(*by, *SPAN).distinct()
    same = lambda a, b: reduce(Column.__and__, [F.col(f"{a}.{c}").eqNullSafe(F.col(f"{b}.{c}")) for c in by])
    a, b = rows.alias("a"), rows.alias("b")
    starts = a.join(b, same("a", "b") & (F.col("b.sys_from") < F.col("a.sys_from")) & (F.col("b.sys_to") >= F.col("a.sys_from")), "left_anti").drop("sys_to").distinct()
    ends = a.join(b, same("a", "b") & (F.col("b.sys_from") <= F.col("a.sys_to")) & (F.col("b.sys_to") > F.col("a.sys_to")), "left_anti").drop("sys_from").distinct()
    pair = starts.alias("s").join(ends.alias("e"), same("s", "e") & (F.col("e.sys_to") > F.col("s.sys_from")))
    return pair.groupBy(*[F.col(f"s.{c}").alias(c) for c in by], F.col("s.sys_from").alias("sys_from")).agg(F.min("e.sys_to").alias("sys_to"))


def united(branches: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, branches)


def tips(branches: list[DataFrame], residual: list[str] | None = None) -> DataFrame:
    """Coalescing by a filter: the tip of each chain stands for all of it, from chain_from to its own end. No exchange.

    Right where branches map rows one to one and keep keys apart. residual: the columns by which a full scan follows, for
    mappings that may leave equal neighbours.
    """
    rows = united(branches).filter("chain_end")
    out = rows.withColumn("sys_from", F.col("chain_from")).drop("chain_from", "chain_end")
    return scan(out, residual) if residual else out


def window_tips(branches: list[DataFrame], w0: str, w1: str, clip: bool = True) -> DataFrame:
    """Coalescing inside [w0, w1) from rows of that window only: of each chain the one piece that ends it or outlasts the
    window. Versions after the window need no read."""
    a, b = iv.at(w0), iv.at(w1)
    rows = united(branches).filter(iv.overlaps_window(a, b) & (F.col("chain_end") | (F.col("sys_to") >= b)))
    start, end = iv.clipped(a, b, "chain_from", "sys_to")
    # unclipped ends are the piece's own: only starts reach back
    out = rows.withColumn("_s", start if clip else F.col("chain_from")).withColumn("_e", end if clip else F.col("sys_to"))
    return out.drop("sys_from", "sys_to", "chain_from", "chain_end").withColumnRenamed("_s", "sys_from").withColumnRenamed("_e", "sys_to")


def none(branches: list[DataFrame]) -> DataFrame:
    """The pieces as stored; right for a single moment, which only one piece of a chain holds."""
    return united(branches).drop("chain_from", "chain_end")
