"""The archive fed by a stream of changes: log ingestion, stateful chaining, windows of change rates, replays, schema steps."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from schemahist.functions import intervals as iv
from schemahist.operators import chain, tjoin
from schemahist.sources import storage


def log_stream(spark: SparkSession, folder: str, name: str = "events") -> DataFrame:
    """A table of a folder as a file stream; a table may be one file or a folder of parts."""
    schema = spark.read.parquet(f"{folder}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").parquet(folder)


class LedgerSink:
    """foreachBatch target: each batch of changes brings the ledger up to date.

    rows: keys, the value, at, and where the stream has control records a boolean step: a record with step set carries no
    change, it seals the live rows at its time, the first moment of a new schema version. A batch writes the live rows and
    those that it closed, in folders of their own; closed rows are never read or written again. A batch that is replayed
    writes the same folder from the same predecessor, so ingestion is idempotent by batch id. The newest state is looked up
    under root, so a sink made anew after a restart goes on where the last one stopped; the query's own progress lies there too.
    """

    def __init__(self, spark: SparkSession, keys: list[str], value: str, value_type: str, root: str | None = None):
        self.spark, self.keys, self.root = spark, keys, root or storage.shared_dir(spark)
        kinds = ", ".join(f"{k} long" for k in keys)
        self.schema = f"{kinds}, value {value_type}, sys_from timestamp_ntz, sys_to timestamp_ntz, chain_from timestamp_ntz, chain_end boolean"
        self.value, self.last = value, storage.newest(spark, self.root, "batch")

    def _stored(self) -> DataFrame:
        return self.spark.read.schema(f"{self.schema}, batch int, open boolean").parquet(self.root)

    def state(self, batch: int) -> DataFrame:
        """The live rows after a batch."""
        if batch < 0:
            return self.spark.createDataFrame([], self.schema)
        return self._stored().filter((F.col("batch") == batch) & F.col("open")).drop("batch", "open")

    def __call__(self, rows: DataFrame, batch: int) -> None:
        is_step = F.col("step") if "step" in rows.columns else F.lit(False)
        changes = rows.filter(~is_step).select(*self.keys, F.col(self.value).alias("value"), "at", F.lit(False).alias("deleted"))
        steps = [r["at"] for r in rows.filter(is_step).select("at").distinct().orderBy("at").collect()]  # one for each schema version
        now, low = self.state(batch - 1), None
        for moment in [*steps, None]:
            part = changes if low is None else changes.filter(F.col("at") > F.lit(low))
            now = chain.apply(now, part if moment is None else part.filter(F.col("at") <= F.lit(moment)), self.keys)
            if moment is not None:
                now, low = storage.staged(chain.cut(now, str(moment))), moment
        now.withColumn("open", F.col("sys_to") == iv.open_end()).write.mode("overwrite").partitionBy("open").parquet(f"{self.root}/batch={batch}")
        self.last = batch

    def ledger(self) -> DataFrame:
        if self.last < 0:
            return self.state(-1)
        return self._stored().filter((F.col("batch") <= self.last) & (~F.col("open") | (F.col("batch") == self.last))).drop("batch", "open")


def ingest(stream: DataFrame, sink: Callable[[DataFrame, int], None]) -> None:
    """All that the stream has now, through the sink; its progress is kept beside the sink's state where that has a root."""
    root = getattr(sink, "root", None)
    where = f"{root}/_progress" if root else storage.shared_dir(stream.sparkSession)
    stream.writeStream.foreachBatch(sink).option("checkpointLocation", where).trigger(availableNow=True).start().awaitTermination()


def to_table(stream: DataFrame, mode: str = "append", report: dict | None = None) -> DataFrame:
    """All that the stream gives now, as a table; modes other than append keep the last full answer. report gets the number
    of rows that came too late for the watermark, as late."""
    spark, path = stream.sparkSession, storage.shared_dir(stream.sparkSession)
    schema = stream.schema

    def write(rows: DataFrame, _: int) -> None:
        rows.write.mode("append" if mode == "append" else "overwrite").parquet(path)

    query = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", storage.shared_dir(spark)).trigger(availableNow=True).start()
    query.awaitTermination()
    if report is not None:
        report["late"] = sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    return spark.read.schema(schema).parquet(path)


CLOSED = "key long, value string, sys_from timestamp, sys_to timestamp, chain_from timestamp"


def closed_pieces(changes: DataFrame) -> DataFrame:
    """Stateful chaining per key: the state is the value in force and its start; a change to another value emits the
    closed piece. changes: key, value, at; equal times follow each other by value."""

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState):
        rows = pd.concat(list(batches)).sort_values(["at", "value"], kind="stable")
        value, start = state.get if state.exists else (None, None)
        out = []
        for v, at in zip(rows["value"], rows["at"]):
            if start is not None and v == value:
                continue
            if start is not None:
                out.append((key[0], value, start, at, start))
            value, start = v, at
        state.update((value, start))
        yield pd.DataFrame(out, columns=["key", "value", "sys_from", "sys_to", "chain_from"])

    return changes.groupBy("key").applyInPandasWithState(step, CLOSED, "value string, start timestamp", "append", GroupStateTimeout.NoTimeout)


def tumbling(stream: DataFrame, width: str, late: str = "1 day") -> DataFrame:
    """Changes per window; late rows within the watermark still count."""
    return stream.withWatermark("at", late).groupBy(F.window("at", width)).agg(F.count(F.lit(1)).alias("n"))


def deduplicated(stream: DataFrame, key: str, late: str = "60 days") -> DataFrame:
    """A replayed log without repeats of a record."""
    return stream.withWatermark("at", late).dropDuplicatesWithinWatermark([key])


def in_force(stream: DataFrame, ledger: DataFrame, on: list[str], moment: str) -> DataFrame:
    """Stream-static as-of join: each record with the value in force at its time."""
    return tjoin.asof(stream, ledger, on, moment)


def schema_step(live: DataFrame, boundary: str) -> tuple[DataFrame, DataFrame]:
    """A control record in the stream: live rows of a touched table are sealed at the boundary, which is the first commit
    time of the new version. Returns what is sealed under the old version and what is live under the new one."""
    cut = chain.cut(live, boundary)
    b = iv.at(boundary)
    return cut.filter(F.col("sys_to") <= b), cut.filter(F.col("sys_to") > b)
