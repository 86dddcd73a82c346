"""Embedding near-duplicates by lattice hashing.

Unit vectors are projected by several seeded random maps to eight dimensions, scaled and shifted, and decoded to the
nearest point of the E8 lattice; each also goes to the neighbouring lattice points nearest to it. Vectors that share a
cell of one table are compared by cosine in double precision. Equal vectors of a label are one class from the start.
A crowded cell is dealt out as pairs of bounded blocks, and a pair that shares several cells is counted in the first.

Defined cases: vectors that are null, empty, all zero, or hold null or non-finite components, and rows without label,
link with nothing; vectors of different lengths are never compared; rows that repeat a vec_id count as vectors of
their own in n_links; rows without vec_id are kept with themselves as no component.
"""

from __future__ import annotations

from itertools import combinations, product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk
from schemahist.llm.components import components

TABLES, PROBES, SCALE = 6, 3, 5.5
BLOCK = 1024


def e8_roots() -> np.ndarray:
    """The 240 shortest vectors, from their two rules."""
    whole = []
    for i, j in combinations(range(8), 2):
        for a, b in product((1, -1), repeat=2):
            v = np.zeros(8)
            v[i], v[j] = a, b
            whole.append(v)
    half = [np.array(s) / 2 for s in product((1, -1), repeat=8) if np.prod(s) > 0]
    return np.array([*whole, *half])


def e8_decode(y: np.ndarray) -> np.ndarray:
    """The nearest lattice point of each row: the better of the two cosets' nearest points."""

    def even(z: np.ndarray) -> np.ndarray:
        r = np.rint(z)
        odd = np.flatnonzero(r.sum(axis=1).astype(np.int64) & 1)
        if len(odd):
            gap = z[odd] - r[odd]
            worst = np.abs(gap).argmax(axis=1)
            r[odd, worst] += np.where(gap[np.arange(len(odd)), worst] >= 0, 1, -1)
        return r

    a, b = even(y), even(y - 0.5) + 0.5
    nearer = ((y - a) ** 2).sum(axis=1) <= ((y - b) ** 2).sum(axis=1)
    return np.where(nearer[:, None], a, b)


_ROOTS = e8_roots()


def cells(unit: np.ndarray, label: np.ndarray, tables: int = TABLES, probes: int = PROBES, scale: float = SCALE, seed: int = 11) -> np.ndarray:
    """Sorted 64-bit cell ids of each row, its own and its probes in every table; the label is part of the id."""
    n, d = unit.shape
    out = np.zeros((n, tables, probes), np.uint64)
    weights = tk.mix(np.arange(1, 9, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
    for t in range(tables):
        r = np.random.default_rng([seed, t, d])
        y = unit @ (r.normal(0, 1, (d, 8)) * scale / np.sqrt(8)) + r.uniform(0, 1, 8)
        near = e8_decode(y)
        score = (y - near) @ _ROOTS.T
        best = np.argpartition(-score, probes - 1, axis=1)[:, : probes - 1]
        points = np.concatenate([near[:, None, :], near[:, None, :] + _ROOTS[best]], axis=1)
        twice = np.rint(points * 2).astype(np.int64).astype(np.uint64)
        salt = tk.mix(label.astype(np.int64).astype(np.uint64) * np.uint64(1 << 16) + np.uint64(t + 1 + (d << 8)))
        out[:, t, :] = tk.mix((twice * weights).sum(axis=2, dtype=np.uint64) + salt[:, None])
    return np.sort(out.reshape(n, -1), axis=1).view(np.int64)


def usable():
    """Whether a row can link: it has an id, a label and a vector of finite components that is not zero."""
    x = F.col("embedding")
    bad = F.exists(x, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    return F.coalesce(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & x.isNotNull() & ~F.coalesce(bad, F.lit(True)) & F.exists(x, lambda c: c != 0), F.lit(False))


def classes(vectors: DataFrame) -> DataFrame:
    """cls (smallest vec_id), label, embedding, copies of every distinct usable vector."""
    return vectors.filter(usable()).groupBy("label", "embedding").agg(F.min("vec_id").alias("cls"), F.count(F.lit(1)).alias("copies"))


def _assigned(batches):
    for batch in batches:
        d = batch.to_pydict()
        sizes = np.array([len(v) for v in d["embedding"]])
        for size in np.unique(sizes):
            pick = np.flatnonzero(sizes == size)
            v = np.array([d["embedding"][i] for i in pick], np.float64)
            unit = v / np.sqrt((v * v).sum(axis=1, keepdims=True))
            own = cells(unit, np.array(d["label"], np.int64)[pick])
            take = pa.array(pick)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), pa.array([x.tobytes() for x in unit], pa.binary()), pa.array(list(own), pa.list_(pa.int64())), batch.column(3).take(take)], ["cls", "unit", "cells", "copies"])


def grouped(batches, keys: int):
    """Arrow tables of whole groups from batches that are sorted by their first columns; one block of groups at a time."""
    held: list[pa.RecordBatch] = []

    def edges(t: pa.Table) -> np.ndarray:
        n = t.num_rows
        change = np.zeros(n, bool)
        change[0] = True
        for k in range(keys):
            c = t.column(k).combine_chunks().to_numpy(zero_copy_only=False)
            change[1:] |= c[1:] != c[:-1]
        return np.flatnonzero(change)

    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        t = pa.Table.from_batches(held)
        at = edges(t)
        if len(at) > 1:
            yield t.slice(0, int(at[-1])), at[:-1]
            held = t.slice(int(at[-1])).to_batches()
    if held:
        t = pa.Table.from_batches(held)
        yield t, edges(t)


def _compared(threshold: float):
    def run(batches):
        for table, starts in grouped(batches, 3):
            col = {n: table.column(n).combine_chunks() for n in table.column_names}
            cell, one, two, side = (col[n].to_numpy(zero_copy_only=False) for n in ("cell", "low", "high", "block"))
            cls, copies = col["cls"].to_numpy(), col["copies"].to_numpy()
            unit, lists = col["unit"].to_pylist(), col["cells"].flatten().to_numpy().reshape(table.num_rows, -1)
            out: list[tuple[np.ndarray, ...]] = []
            for a, b in zip(starts.tolist(), [*starts[1:].tolist(), table.num_rows]):
                if b - a < 2:
                    continue
                u = np.frombuffer(b"".join(unit[a:b]), np.float64).reshape(b - a, -1)
                own = lists[a:b]
                i, j = np.nonzero(np.triu(u @ u.T >= threshold, 1))
                if one[a] != two[a]:  # a pair of blocks: pairs inside one block have their own tile
                    across = side[a:b][i] != side[a:b][j]
                    i, j = i[across], j[across]
                if not len(i):
                    continue
                weight, label = np.zeros(b - a, np.int64), cls[a:b].copy()
                for k in range(0, len(i), 20000):
                    x, y = i[k : k + 20000], j[k : k + 20000]
                    earlier = own[x] < cell[a]
                    first = ~((own[x][:, :, None] == own[y][:, None, :]).any(axis=2) & earlier).any(axis=1)
                    np.add.at(weight, x[first], copies[a:b][y[first]])
                    np.add.at(weight, y[first], copies[a:b][x[first]])
                while True:
                    before = label.copy()
                    np.minimum.at(label, i, label[j])
                    np.minimum.at(label, j, label[i])
                    if (before == label).all():
                        break
                at = np.flatnonzero((weight > 0) | (label != cls[a:b]))
                out.append((cls[a:b][at], label[at], weight[at]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x), pa.int64()) for x in zip(*out)], ["a", "b", "links"])

    return run


def near_duplicates(vectors: DataFrame, threshold: float = 0.98) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row.

    Cells are dealt out as pairs of ids; a vector travels only to the cells that it shares with another one.
    """
    kind = "float" if vectors.schema["embedding"].dataType.simpleString() == "array<float>" else "double"
    vectors = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.transform(F.col("embedding").cast(f"array<{kind}>"), lambda c: c + F.lit(0.0).cast(kind)).alias("embedding"), F.col("label").cast("long").alias("label"))
    own = tk.staged(classes(vectors))
    assigned = tk.staged(own.select("cls", "label", "embedding", "copies").mapInArrow(_assigned, "cls long, unit binary, cells array<long>, copies long"))
    ids = assigned.select("cls", F.explode(F.array_distinct("cells")).alias("cell"))
    size = ids.groupBy("cell").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("cell", F.ceil(F.col("n") / BLOCK).cast("int").alias("blocks"))
    shared = ids.join(size, "cell").withColumn("block", F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int"))
    dealt = shared.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).join(assigned, "cls")
    tiles = dealt.select("cell", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "block", "cls", "unit", "cells", "copies")
    tiles = tiles.repartition("cell", "low", "high").sortWithinPartitions("cell", "low", "high")
    found = tk.staged(tiles.mapInArrow(_compared(threshold), "a long, b long, links long"))
    links = found.groupBy(F.col("a").alias("cls")).agg(F.sum("links").alias("links"))
    comps = components(found.filter("a <> b").select("a", "b"))
    # rows find their class by two fingerprints of the vector, so that no vector is shuffled again
    marks = [F.xxhash64(F.lit(k), "label", "embedding").alias(f"f{k}") for k in (1, 2)]
    told = own.select("cls", "copies", *marks).join(links, "cls", "left").join(comps.withColumnRenamed("a", "cls"), "cls", "left")
    told = told.select("f1", "f2", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("component", "cls").alias("component_id"))
    out = vectors.select("vec_id", *[F.when(usable(), m).alias(f"f{k}") for k, m in zip((1, 2), marks)]).join(told, ["f1", "f2"], "left")
    out = out.select("vec_id", F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
