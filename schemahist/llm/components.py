"""Connected components of an edge table by alternating star contractions.

Each round links every vertex's larger neighbours, then its smaller ones, to the smallest vertex next to it, until
every component is a star around its smallest vertex. Minima are aggregated before they are dealt out, so a vertex
with very many neighbours does not meet in one task; each round's edges are written to the shared folder. Edges whose
counted number is at most FEW are settled by one task instead, with the same answer.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk

#: Edges that one task may take: a few megabytes.
FEW = 200_000


def _settled(batches):
    """Components of all edges at once, by union with path halving."""
    parent: dict[int, int] = {}

    def root(v: int) -> int:
        while parent.setdefault(v, v) != v:
            parent[v] = v = parent[parent[v]]
        return v

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            x, y = root(a), root(b)
            if x != y:
                parent[max(x, y)] = min(x, y)
    rows = [(v, root(v)) for v in list(parent)]
    rows = [r for r in rows if r[0] != r[1]]
    if rows:
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], ["a", "component"])


def _large(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.filter("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b")


def _small(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    moved = down.join(least, "a").filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).filter("a <> b").distinct()


def components(edges: DataFrame) -> DataFrame:
    """a, component (its smallest member) for every vertex that is not its component's smallest; edges: a, b long."""
    now = tk.staged(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct())
    if now.count() <= FEW:
        return tk.staged(now.coalesce(1).mapInArrow(_settled, "a long, component long"))
    while True:
        # a star forest: no vertex has two parents, and no parent has one
        seen = now.select("a", F.lit(1).alias("below"), F.lit(0).alias("above")).unionByName(now.select(F.col("b").alias("a"), F.lit(0).alias("below"), F.lit(1).alias("above")))
        sums = seen.groupBy("a").agg(F.sum("below").alias("below"), F.max("above").alias("above"))
        if sums.filter("below > 1 or (below > 0 and above > 0)").isEmpty():
            return now.select("a", F.col("b").alias("component"))
        now = tk.staged(_small(_large(now)))
