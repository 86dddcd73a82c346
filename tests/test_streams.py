"""Streams that follow event time: late rows, timers, restarts; the planner of many tables."""

import random

import pytest
from pyspark.sql import functions as F

from schemahist.operators import chain, tjoin
from schemahist.sources import storage
from schemahist.streaming import ingest, timed
from schemahist.workloads import figures

SCHEMA = "key long, value string, sys_from timestamp_ntz, sys_to timestamp_ntz"


def _pieces(spark, rows):
    made = spark.createDataFrame(rows, "key long, value string, f string, t string")
    return made.select("key", "value", F.col("f").cast("timestamp_ntz").alias("sys_from"), F.col("t").cast("timestamp_ntz").alias("sys_to"))


def _one_by_one(spark, deliveries, schema=SCHEMA):
    path = storage.shared_dir(spark)
    for rows in deliveries:
        _pieces(spark, rows).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def test_coalescing_counts_late_pieces(spark):
    """Pieces out of order inside the lateness merge; a piece behind the watermark is dropped and counted."""
    first = [(1, "a", "2024-01-05", "2024-01-08"), (1, "b", "2024-01-01", "2024-01-03")]
    second = [(1, "a", "2024-01-03", "2024-01-05"), (2, "a", "2024-01-20", "2024-01-22")]
    between = [(3, "z", "2024-01-21", "2024-01-22")]  # rows are late by the watermark of the delivery before the last one
    third = [(1, "a", "2024-01-02", "2024-01-03"), (2, "a", "2024-01-22", "9999-12-31")]
    report = {}
    got = ingest.to_table(timed.coalesced(_one_by_one(spark, [first, second, between, third]), "4 days"), report=report)
    rows = {(r.key, r.value, str(r.sys_from)[:10], str(r.sys_to)[:10]) for r in got.select("key", "value", F.col("sys_from").cast("string").alias("sys_from"), F.col("sys_to").cast("string").alias("sys_to")).collect()}
    assert rows == {(1, "a", "2024-01-03", "2024-01-08"), (1, "b", "2024-01-01", "2024-01-03")}
    assert report["late"] == 1


def test_timers_cut_keys_without_changes(spark):
    """A key that never changes again is cut at each boundary that the watermark passes."""
    schema = "key long, value string, at timestamp_ntz"
    path = storage.shared_dir(spark)
    rows = [(1, "a", "2024-01-01"), (2, "b", "2024-01-02"), (2, "c", "2024-01-15"), (2, "d", "2024-02-10")]
    made = spark.createDataFrame(rows, "key long, value string, a string").select("key", "value", F.col("a").cast("timestamp_ntz").alias("at"))
    made.coalesce(1).write.parquet(path)
    out = ingest.to_table(timed.chained_pieces(spark.readStream.schema(schema).parquet(path), ["2024-01-08", "2024-01-15", "2024-02-20"]))
    got = {(r.key, r.value, str(r.sys_from)[:10], str(r.sys_to)[:10], r.chain_end) for r in out.collect()}
    assert got == {
        (1, "a", "2024-01-01", "2024-01-08", False), (1, "a", "2024-01-08", "2024-01-15", False),
        (2, "b", "2024-01-02", "2024-01-08", False), (2, "b", "2024-01-08", "2024-01-15", True), (2, "c", "2024-01-15", "2024-02-10", True),
    }


def test_a_new_sink_goes_on_where_the_last_one_stopped(spark):
    """Batches over several runs, each with a sink made anew, give the ledger of one run; sealed rows are written once."""
    schema, r = "key long, v string, at timestamp_ntz", random.Random(4)
    rows = [(r.randrange(6), r.choice("xyz"), f"2024-01-{1 + d:02} {r.randrange(24):02}:{r.randrange(60):02}:{i % 60:02}") for d in range(12) for i in range(8)]
    made = spark.createDataFrame(rows, "key long, v string, a string").select("key", "v", F.col("a").cast("timestamp_ntz").alias("at")).dropDuplicates(["key", "at"])
    made = storage.staged(made)
    there, root = storage.shared_dir(spark), storage.shared_dir(spark)
    for low, high in ((1, 4), (5, 8), (9, 12)):
        made.filter((F.dayofmonth("at") >= low) & (F.dayofmonth("at") <= high)).write.mode("append").parquet(there)
        sink = ingest.LedgerSink(spark, ["key"], "v", "string", root)
        ingest.ingest(spark.readStream.schema(schema).parquet(there), sink)
    empty = spark.createDataFrame([], sink.schema)
    whole = chain.apply(empty, made.select("key", F.col("v").alias("value"), "at", F.lit(False).alias("deleted")), ["key"])
    text = lambda df: sorted(map(tuple, df.select("key", "value", F.col("sys_from").cast("string"), F.col("sys_to").cast("string"), "chain_end").collect()))
    assert text(sink.ledger()) == text(whole)
    stored = spark.read.parquet(root)
    assert stored.filter("not open").count() == whole.filter("sys_to < timestamp'9999-12-31'").count()


@pytest.mark.parametrize("seed", range(30))
def test_planned_pairs_are_those_that_overlap(seed):
    r = random.Random(seed)

    def side(n):
        spans = [(a, a + r.randrange(1, 9)) for a in (r.randrange(30) for _ in range(n))]
        return [tjoin.Lifetime(str(i), f"{a:03}", f"{b:03}") for i, (a, b) in enumerate(spans)]

    left, right = side(r.randrange(1, 12)), side(r.randrange(1, 12))
    want = {(i, j) for i, x in enumerate(left) for j, y in enumerate(right) if x.start < y.end and y.start < x.end}
    plan = tjoin.plan_pairs(left, right)
    assert list(plan.pairs) == sorted(want) and plan.possible == len(left) * len(right)


def test_planning_grows_with_the_tables():
    for n in (50, 400):
        plan = tjoin.plan_pairs(*figures._lifetimes(n))
        assert len(plan.pairs) == 2 * n - 1 and plan.monotonic
