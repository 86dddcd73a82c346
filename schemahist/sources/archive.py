"""The stored archive: <root>/<table>/<column>/version=<k>/chain_end=<bool>/seg=<live|sealed>/.

The version folder makes visible to the planner that a version's pieces lie in its period, the chain_end folder turns tip
coalescing into partition pruning, and seg=live holds the only rows that a later change may close. Files are sorted by
key and start, so row groups can be skipped by either.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import chain
from schemahist.plans import steps as st
from schemahist.plans.catalog import History

PARTITIONS = ["version", "chain_end", "seg"]


class Archive:
    def __init__(self, spark: SparkSession, root: str, history: History, types: dict[tuple[str, str], tuple[str, str]]):
        self.spark, self.root, self.history, self.types = spark, root, history, types

    @classmethod
    def build(cls, spark: SparkSession, root: str, history: History, contents: dict[tuple[str, str], DataFrame], sealed: dict[str, str] | None = None, files: int = 1) -> Archive:
        """Fragment whole ledgers (key, value, sys_from, sys_to) by (table, column) as the history stores them, and write.

        sealed: tables that a joining step dropped, with the time; pieces that end then are no tips, for whether their joined
        chain goes on is a property of the pair.
        """
        stored: dict[tuple[str, str], list[int]] = {}
        for t, c, k in history.stored():
            stored.setdefault((t, c), []).append(k)

        def write(item):
            (t, c), versions = item
            rows = chain.fragment(contents[t, c], [(k, *history.lifetime(t, c, k)) for k in versions])
            if sealed and t in sealed:
                rows = rows.withColumn("chain_end", F.col("chain_end") & (F.col("sys_to") != iv.at(sealed[t])))
            rows = rows.withColumn("seg", F.when(F.col("sys_to") == iv.open_end(), "live").otherwise("sealed"))
            spread = rows.coalesce(1) if files == 1 else rows.repartition(files, "key")
            spread.sortWithinPartitions(*PARTITIONS, "key", "sys_from").write.partitionBy(*PARTITIONS).parquet(f"{root}/{t}/{_folder(c)}")

        with ThreadPoolExecutor(6) as pool:  # many small jobs: the driver only waits for them
            list(pool.map(write, [x for x in stored.items() if x[0] in contents]))
        types = {k: tuple(df.schema[n].dataType.simpleString() for n in ("key", "value")) for k, df in contents.items()}
        return cls(spark, root, history, types)

    def _schema(self, table: str, column: str) -> str:
        key, value = self.types[table, column]
        return f"key {key}, value {value}, sys_from timestamp_ntz, sys_to timestamp_ntz, chain_from timestamp_ntz, version int, chain_end boolean, seg string"

    def ledger(self, table: str, column: str, version: int | None = None) -> DataFrame:
        """Stored pieces of a column, of one stored version or of all."""
        rows = self.spark.read.schema(self._schema(table, column)).parquet(f"{self.root}/{table}/{_folder(column)}")
        return rows if version is None else rows.filter(F.col("version") == version)

    def logical(self, table: str, column: str, version: int) -> DataFrame:
        """The part of a column's history that lies in one version's period, whole pieces or cut to it."""
        v = self.history.version(version)
        rows = self.ledger(table, column, self.history.physical(table, column, version))
        inside = rows.filter(iv.overlaps_window(iv.at(v.start), iv.at(v.end)))
        start, end = iv.clipped(iv.at(v.start), iv.at(v.end))
        return inside.select("key", "value", start.alias("sys_from"), end.alias("sys_to"))

    def empty(self, table: str, column: str) -> DataFrame:
        key, value = self.types.get((table, column), ("long", "string"))
        return self.spark.createDataFrame([], f"key {key}, value {value}, sys_from timestamp_ntz, sys_to timestamp_ntz")

    def check(self) -> DataFrame:
        """Chain-rule violations of all stored ledgers: table, column, key (as text), rule."""
        out = None
        for (t, c), (kind, _) in self.types.items():
            versions = [k for a, b, k in self.history.stored() if (a, b) == (t, c)]
            found = chain.check(self.ledger(t, c), ["key"], [(k, *self.history.lifetime(t, c, k)) for k in versions])
            rows = found.select(F.lit(t).alias("relation"), F.lit(c).alias("attribute"), F.col("key").cast("string").alias("key"), "rule")
            out = rows if out is None else out.unionByName(rows)
        return out

    def sizes(self) -> DataFrame:
        """relation, attribute, version, n_rows, n_bytes of the stored ledgers, from file metadata."""
        out = None
        for t, c in self.types:
            rows = self.ledger(t, c).select("version", "_metadata.file_path", "_metadata.file_size")
            per = rows.groupBy("version", "file_path").agg(F.count(F.lit(1)).alias("n"), F.max("file_size").alias("b")).groupBy("version").agg(F.sum("n").alias("n_rows"), F.sum("b").alias("n_bytes"))
            per = per.select(F.lit(t).alias("relation"), F.lit(c).alias("attribute"), "version", "n_rows", "n_bytes")
            out = per if out is None else out.unionByName(per)
        return out


def _folder(column: str) -> str:
    return "key_ledger" if column == st.KEY else column


class MemoryArchive(Archive):
    """The same over DataFrames, unwritten: for small archives and tests."""

    def __init__(self, spark: SparkSession, history: History, contents: dict[tuple[str, str], DataFrame], sealed: dict[str, str] | None = None):
        types = {k: tuple(df.schema[n].dataType.simpleString() for n in ("key", "value")) for k, df in contents.items()}
        super().__init__(spark, "", history, types)
        self.contents, self.sealed = contents, sealed or {}

    def ledger(self, table: str, column: str, version: int | None = None) -> DataFrame:
        stored = [k for t, c, k in self.history.stored() if (t, c) == (table, column) and version in (None, k)]
        rows = chain.fragment(self.contents[table, column], [(k, *self.history.lifetime(table, column, k)) for k in stored])
        if table in self.sealed:
            rows = rows.withColumn("chain_end", F.col("chain_end") & (F.col("sys_to") != iv.at(self.sealed[table])))
        return rows.withColumn("seg", F.when(F.col("sys_to") == iv.open_end(), "live").otherwise("sealed"))
