"""The user archive fed by streams that follow event time, by control records, and over a stop and restart."""

from __future__ import annotations

from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import chain
from schemahist.sources import storage
from schemahist.streaming import ingest, timed
from schemahist.workloads import surround

BOUNDARIES = [start for _, start, _ in surround.WEEKS[1:]]
PIECE = ("key", "value", "sys_from", "sys_to", "chain_end")


def stream_boundary_timers(spark, sf):
    """Pieces of values in force, cut weekly by timers; pieces that are still open are left out."""
    changes = surround._changes(ingest.log_stream(spark, sf)).withColumnRenamed("v", "value")
    return ingest.to_table(timed.chained_pieces(changes, BOUNDARIES)).select(*PIECE)


def stream_scan(spark, sf):
    """Weekly pieces, delivered week by week, merged by scanning; runs are given out once the watermark is past them."""
    cut = storage.staged(chain.fragment(surround._user_ledger(spark, sf), surround.WEEKS))
    path = storage.shared_dir(spark)
    for version, _, _ in surround.WEEKS:  # one delivery for each version
        cut.filter(F.col("version") == version).select("key", "value", "sys_from", "sys_to").write.mode("append").parquet(path)
    pieces = spark.readStream.schema("key long, value string, sys_from timestamp_ntz, sys_to timestamp_ntz").option("maxFilesPerTrigger", 8).parquet(path)
    return ingest.to_table(timed.coalesced(pieces, "8 days"))


def _windows(kind):
    def run(spark, sf):
        e = ingest.log_stream(spark, sf).withColumn("at", F.col("ts").cast("timestamp"))
        if kind == "session":
            out = ingest.to_table(timed.sessions(e, "6 hours", "user_id"), "complete")
            return out.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("sys_from"), F.col("session_window.end").cast("timestamp_ntz").alias("sys_to"), "n")
        out = ingest.to_table(timed.sliding(e, "1 day", "12 hours", "event_type"), "complete")
        return out.select(F.col("window.start").cast("timestamp_ntz").alias("sys_from"), "event_type", "n")

    return run


def _delivered(spark, sf) -> tuple[str, str]:
    """Folder and schema of the log with control records, in three deliveries by time."""
    changes = surround._changes(storage.table(spark, sf, "events")).withColumn("step", F.lit(False))
    rows = changes
    for b in BOUNDARIES:
        rows = rows.unionByName(spark.range(1).select(F.lit(None).cast("long").alias("key"), F.lit(None).cast("string").alias("v"), iv.at(b).alias("at"), F.lit(True).alias("step")))
    path = storage.shared_dir(spark)
    for low, high in (("2000-01-01", "2024-01-10"), ("2024-01-10", "2024-01-20"), ("2024-01-20", iv.OPEN)):
        rows.filter((F.col("at") >= iv.at(low)) & (F.col("at") < iv.at(high))).coalesce(1).write.parquet(f"{path}/{low}")
    return path, "key long, v string, at timestamp_ntz, step boolean"


def _ingested(spark, sf, restart: bool):
    """The log with control records, in deliveries; with restart, a new sink and a new query take over after each one."""
    path, schema = _delivered(spark, sf)
    root = storage.shared_dir(spark)
    there = storage.shared_dir(spark)
    names = ("2000-01-01", "2024-01-10", "2024-01-20")
    for k, name in enumerate(names):
        spark.read.schema(schema).parquet(f"{path}/{name}").write.mode("append").parquet(there)
        if restart or k == len(names) - 1:
            sink = ingest.LedgerSink(spark, ["key"], "v", "string", root)
            ingest.ingest(spark.readStream.schema(schema).parquet(there), sink)
    return sink.ledger().select(*PIECE)


def stream_control(spark, sf):
    """Control records in the stream seal the live rows at each boundary."""
    return _ingested(spark, sf, restart=False)


def stream_restart(spark, sf):
    return _ingested(spark, sf, restart=True)


QUERIES = {
    "stream_boundary_timers": stream_boundary_timers, "stream_scan": stream_scan, "stream_sliding": _windows("sliding"), "stream_session": _windows("session"),
    "stream_control": stream_control, "stream_restart": stream_restart,
}

_weeks = ", ".join(f"(timestamp '{a}', timestamp '{b}')" for a, b in [("1990-01-01", BOUNDARIES[0]), *zip(BOUNDARIES, [*BOUNDARIES[1:], iv.OPEN])])
_CUT = surround._UL + f"""
, w as (select * from (values {_weeks}) w(a, b)),
p as (select key, value, greatest(sys_from, a) as sys_from, least(sys_to, b) as sys_to, sys_to <= b as chain_end from l join w on sys_from < b and sys_to > a)"""

ORACLES = {
    "stream_boundary_timers": _CUT + "\nselect key, value, sys_from, sys_to, chain_end from p where sys_to < timestamp '9999-12-31'",
    **dict.fromkeys(("stream_control", "stream_restart"), _CUT + "\nselect key, value, sys_from, sys_to, chain_end from p"),
    "stream_scan": surround._UL + "\nselect key, value, sys_from, sys_to from l where sys_to < (select max(sys_from) from l) - interval 8 day",
    "stream_sliding": surround.ORACLES["op_sliding"], "stream_session": surround.ORACLES["op_session"],
}
