"""Cost and accuracy measures: time, rewriting latency, plan shape, store sizes, equality of answers."""

from __future__ import annotations

import re
import statistics
import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from schemahist.plans import docrewrite, ir, rewrite
from schemahist.plans import steps as st
from schemahist.plans.catalog import History
from schemahist.plans.mapping import Mapper
from schemahist.sources import storage


@dataclass(frozen=True)
class Timing:
    mean: float
    std: float
    runs: tuple[float, ...]


def run(df: DataFrame) -> None:
    """Compute all rows and columns, keep none."""
    df.write.format("noop").mode("overwrite").save()


def timed(make: Callable[[], DataFrame], runs: int = 5, cold: bool = True) -> Timing:
    """Mean and deviation of whole runs, rewriting and planning included. cold clears Spark's cache before each run; the
    operating system's page cache stays."""
    found = []
    for _ in range(runs):
        if cold and (spark := SparkSession.getActiveSession()):
            spark.catalog.clearCache()
        began = time.perf_counter()
        run(make())
        found.append(time.perf_counter() - began)
    return Timing(statistics.fmean(found), statistics.stdev(found) if runs > 1 else 0.0, tuple(found))


def ratio(slow: Timing, fast: Timing) -> float:
    return slow.mean / fast.mean


def scaling(sizes: list[float], times: list[float]) -> float:
    """Slope of log time over log size: 1 is linear."""
    import math

    x, y = [math.log(s) for s in sizes], [math.log(t) for t in times]
    mx, my = statistics.fmean(x), statistics.fmean(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y)) / sum((a - mx) ** 2 for a in x)


@dataclass(frozen=True)
class Shape:
    exchanges: int
    broadcasts: int
    sorts: int
    scans: int
    joins: int
    python: int


def shape(df: DataFrame) -> Shape:
    """Operators of the physical plan before adaptive changes; does not depend on timing."""
    text = df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[-1]
    count = lambda pattern: len(re.findall(pattern, text))
    return Shape(count(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|Single)"), count(r"BroadcastExchange"), count(r"[+-] \*?(?:\(\d+\) )?Sort \[|\bSort \["), count(r"(?:File)?Scan parquet"), count(r"SortMergeJoin|BroadcastHashJoin|ShuffledHashJoin|NestedLoopJoin"), count(r"InPandas|InArrow|ArrowEval|BatchEval"))


def same_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: how many rows, with multiplicity, only one side has."""
    b = b.select(*a.columns)
    return a.exceptAll(b).select(F.lit("left").alias("side")).unionByName(b.exceptAll(a).select(F.lit("right").alias("side"))).agg(F.count(F.when(F.col("side") == "left", 1)).alias("only_left"), F.count(F.when(F.col("side") == "right", 1)).alias("only_right"))


def volume(df: DataFrame) -> DataFrame:
    """Rows and approximate bytes of an answer."""
    return df.agg(F.count(F.lit(1)).alias("n_rows"), F.coalesce(F.sum(F.octet_length(F.to_json(F.struct(*df.columns)))), F.lit(0)).alias("n_bytes"))


def storage_overhead(plain_bytes: int, chained_bytes: int) -> float:
    return chained_bytes / plain_bytes - 1


# ---- rewriting latency over a long chain ------------------------------------------------------------------------

LONG_CHAIN, BIG_STEPS = 171, (12, 131, 138)


def long_chain(n: int = LONG_CHAIN, starts: list[str] | None = None) -> History:
    """A deterministic chain of n versions over five tables: a hot table gains a column and loses it again next to the
    head, larger steps lie at fixed distances, small ones on one table or another fill the rest. starts: when each begins."""
    starts = starts or [_moment(k) for k in range(n)]
    tables = {f"t{i}": tuple(f"c{j}" for j in range(6)) for i in range(5)}
    steps: dict[int, tuple[st.Step, ...]] = {1: (st.DropColumn("t0", "hot"),), 2: (st.AddColumn("t0", "hot", source="c0", function="head"),)}
    steps[BIG_STEPS[0]] = (st.RenameTable("t1_old", "t1"),)
    steps[BIG_STEPS[1]] = (st.RenameColumn("t2", "x2", "c2"), st.RenameColumn("t2", "x3", "c3"))
    steps[BIG_STEPS[2]] = (st.DecomposeTable("t34", (("t3", tuple(f"c{j}" for j in range(6))), ("t4", tuple(f"c{j}" for j in range(6))))),)
    # the first schema is the last one with the big steps undone
    tables["t1_old"] = tables.pop("t1")
    tables["t2"] = ("c0", "c1", "x2", "x3", "c4", "c5")
    tables.pop("t3"), tables.pop("t4")
    tables["t34"] = tuple(f"c{j}" for j in range(6))
    changes = []
    for distance in range(n - 1, 0, -1):
        k = n - distance
        own = steps.get(distance) or ((st.AddColumn("t0", f"extra{k}", value=k),) if distance % 3 == 0 else (st.Nop(),))
        changes.append((starts[k], own))
    return History.build(tables, starts[0], changes)


def _moment(k: int) -> str:
    from datetime import date, timedelta

    return (date(2003, 4, 1) + timedelta(days=10 * k)).isoformat()


QUESTIONS = [(f"t{i}", (f"c{j}", f"c{j + 1}")) for i in range(5) for j in range(4)]


def rewrite_latency(history: History, compose: bool = True, distances: list[int] | None = None) -> list[tuple[int, float]]:
    """(distance, mean milliseconds) of rewriting the twenty questions from the head to a version so far back."""
    head, out = history.head, []
    mapper = Mapper(history, compose)
    for d in distances or range(1, head):
        moment = history.version(head - d).start
        began = time.perf_counter()
        for table, columns in QUESTIONS:
            rewrite.plan(ir.Query(table, columns, head, ir.TimeSpec("point", moment)), history, mapper=mapper)
        out.append((d, 1000 * (time.perf_counter() - began) / len(QUESTIONS)))
    return out


SHOWN = (1, 2, *BIG_STEPS, 50, 100, 170)


def document_latency(history: History, distances: tuple[int, ...] = SHOWN) -> list[tuple[int, float]]:
    """The same for rewriting on the document form, as text."""
    head, out = history.head, []
    for d in distances:
        time_ = ir.TimeSpec("point", history.version(head - d).start)
        began = time.perf_counter()
        for table, columns in QUESTIONS:
            docrewrite.texts(ir.Query(table, columns, head, time_), history)
        out.append((d, 1000 * (time.perf_counter() - began) / len(QUESTIONS)))
    return out


def order_days(spark: SparkSession, folder: str) -> list[tuple[str, int]]:
    """Each day of the given orders with their number, in order of time; as many as the calendar of the data has days."""
    rows = storage.table(spark, folder, "orders").filter("o_orderdate is not null").groupBy("o_orderdate").count().orderBy("o_orderdate").collect()
    return [(str(r[0]), r[1]) for r in rows]


def latency_table(spark: SparkSession, folder: str) -> DataFrame:
    """version distance, orders placed while that version held, milliseconds with composed mappings, with step-by-step replay
    and on the document form; the versions begin on days of the given orders, evenly spread."""
    days = order_days(spark, folder)
    if len(days) < LONG_CHAIN:
        raise ValueError(f"{LONG_CHAIN} versions need orders of as many days, not {len(days)}")
    first = [k * len(days) // LONG_CHAIN for k in range(LONG_CHAIN)]
    h = long_chain(starts=[days[i][0] for i in first])
    held = [sum(n for _, n in days[i:j]) for i, j in zip(first, [*first[1:], len(days)])]
    fast = dict(rewrite_latency(h))
    slow = dict(rewrite_latency(h, compose=False, distances=list(SHOWN)))
    text = dict(document_latency(h))
    return spark.createDataFrame([(d, held[h.head - d - 1], ms, slow.get(d), text.get(d)) for d, ms in fast.items()], "distance int, n_orders long, composed_ms double, replayed_ms double, document_ms double")
