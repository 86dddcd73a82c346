"""Stream operators that follow event time: chaining with boundary timers, scan coalescing, sliding and session windows.

Times inside states are microseconds, for open ends lie beyond what pandas can hold.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

PIECES = "key long, value string, f long, t long, c long, chain_end boolean"
RUNS = "key long, value string, f long, t long"


def micros(column: str):
    """A time without zone as microseconds of the session's zone."""
    return F.unix_micros(F.col(column).cast("timestamp"))


def moment(column: str):
    return F.timestamp_micros(F.col(column)).cast("timestamp_ntz")


def chained_pieces(changes: DataFrame, boundaries: list[str], late: str = "1 hour") -> DataFrame:
    """Stateful chaining per key, cut at the boundaries of schema versions: key, value, sys_from, sys_to, chain_from, chain_end.

    changes: key, value, at. The state is the value in force, the start of its piece and of its chain. A change to another
    value ends the chain; a boundary that a later change or the watermark has passed ends the piece only. An event-time
    timer stands at the next boundary, so keys without changes are cut too. Changes at one time follow each other by value;
    a change at a boundary belongs to the new version. Changes later than the watermark allows are dropped by the engine.
    """
    spark = changes.sparkSession
    zone = spark.conf.get("spark.sql.session.timeZone")
    cuts = sorted(int(pd.Timestamp(b, tz=zone).value // 1000) for b in boundaries)

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState):
        value, start, chain = state.get if state.exists else (None, None, None)
        out = []

        def cut(upto: int, strictly: bool) -> None:
            nonlocal start
            for b in cuts:
                if start is not None and start < b and (b < upto or (b == upto and not strictly)):
                    out.append((key[0], value, start, b, chain, False))
                    start = b

        if not state.hasTimedOut:
            rows = pd.concat(list(batches)).sort_values(["m", "value"], kind="stable")
            for v, at in zip(rows["value"], rows["m"]):
                at = int(at)
                if start is not None and at < start:
                    continue  # older than a boundary that was passed
                cut(at, True)
                if start is not None and v == value:
                    continue
                if start is not None and start < at:
                    out.append((key[0], value, start, at, chain, True))
                value, start, chain = v, at, at
        cut(state.getCurrentWatermarkMs() * 1000, False)
        state.update((value, start, chain))
        if ahead := [b for b in cuts if b > start and b // 1000 > state.getCurrentWatermarkMs()]:
            state.setTimeoutTimestamp(ahead[0] // 1000)
        yield pd.DataFrame(out, columns=["key", "value", "f", "t", "c", "chain_end"])

    rows = changes.select("key", "value", F.col("at").cast("timestamp").alias("at"), micros("at").alias("m")).withWatermark("at", late)
    pieces = rows.groupBy("key").applyInPandasWithState(step, PIECES, "value string, start long, chain long", "append", GroupStateTimeout.EventTimeTimeout)
    return pieces.select("key", "value", moment("f").alias("sys_from"), moment("t").alias("sys_to"), moment("c").alias("chain_from"), "chain_end")


def coalesced(pieces: DataFrame, late: str = "1 day") -> DataFrame:
    """Scan coalescing of a stream of pieces (key, value, sys_from, sys_to): one row for each run of pieces that touch or
    overlap, given out once the watermark has passed its end.

    Pieces may come in any order inside the lateness; older ones are dropped and counted (see ingest.to_table). The state of
    a key and value holds the runs that may still grow; a run with an open end stays there.
    """

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState):
        starts, ends = state.get if state.exists else ([], [])
        runs = list(zip(starts, ends))
        if not state.hasTimedOut:
            for rows in batches:
                runs += list(zip(rows["f"].astype(int), rows["t"].astype(int)))
        merged: list[list[int]] = []
        for f, t in sorted(runs):
            if merged and f <= merged[-1][1]:
                merged[-1][1] = max(merged[-1][1], t)
            else:
                merged.append([f, t])
        now = state.getCurrentWatermarkMs() * 1000
        done = [r for r in merged if r[1] < now]
        left = [r for r in merged if r[1] >= now]
        if left:
            state.update(([f for f, _ in left], [t for _, t in left]))
            state.setTimeoutTimestamp(max(min(t for _, t in left) // 1000, state.getCurrentWatermarkMs()) + 1)
        elif state.exists:
            state.remove()
        yield pd.DataFrame([(key[0], key[1], f, t) for f, t in done], columns=["key", "value", "f", "t"])

    rows = pieces.select("key", "value", F.col("sys_from").cast("timestamp").alias("at"), micros("sys_from").alias("f"), micros("sys_to").alias("t")).withWatermark("at", late)
    runs = rows.groupBy("key", "value").applyInPandasWithState(step, RUNS, "starts array<long>, ends array<long>", "append", GroupStateTimeout.EventTimeTimeout)
    return runs.select("key", "value", moment("f").alias("sys_from"), moment("t").alias("sys_to"))


def sliding(stream: DataFrame, width: str, slide: str, *by: str, late: str = "1 day") -> DataFrame:
    """Changes per sliding window; late rows within the watermark still count."""
    return stream.withWatermark("at", late).groupBy(F.window("at", width, slide), *by).agg(F.count(F.lit(1)).alias("n"))


def sessions(stream: DataFrame, gap: str, *by: str, late: str = "1 day") -> DataFrame:
    """Changes per session: records of one key that follow each other within the gap."""
    return stream.withWatermark("at", late).groupBy(*by, F.session_window("at", gap)).agg(F.count(F.lit(1)).alias("n"))
