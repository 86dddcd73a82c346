"""Vectorised text kernels shared by the operators: flat byte views of Arrow text columns, word tables and
polynomial fingerprints modulo 2**64 whose byte values are drawn from a fixed pseudo-random table.

A fingerprint depends on the content only, so equal texts have equal fingerprints in every task and every run.
Buffers are cut to a few megabytes, so memory does not follow the size of an Arrow batch; a single text longer
than that is one buffer of its own.
"""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

# freed buffers go back to the system: idle Python workers stay small
pa.set_memory_pool(pa.system_memory_pool())

CHUNK = 1 << 19
_BASE = 0x9E3779B97F4A7C15 | 1
_WORD_BASE = 0xD6E8FEB86659FD93 | 1

SPACES = bytes([0x20, *range(0x09, 0x0E)])
PLAIN_WORD = np.ones(256, bool)
PLAIN_WORD[list(SPACES)] = False
#: ASCII letters and digits and every byte of a non-ASCII character.
ALNUM_WORD = np.zeros(256, bool)
ALNUM_WORD[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of uint64 values (splitmix finaliser)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x = x * np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BYTE_VALUES = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xA24BAED4963EE407))
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n at least."""
    have = _powers.get(base)
    if have is None or len(have[0]) < n:
        size = max(n, 1 << 16)
        inverse = pow(base, -1, 1 << 64)
        have = tuple(np.concatenate(([np.uint64(1)], np.cumprod(np.full(size - 1, b, np.uint64)))) for b in (base, inverse))
        _powers[base] = have if size <= 4 * CHUNK else have
        if size > 2 * CHUNK:  # one very long text does not keep its tables
            del _powers[base]
    return have[0][:n], have[1][:n]


class Rolling:
    """Fingerprints of arbitrary ranges of a sequence of uint64 values."""

    def __init__(self, values: np.ndarray, base: int):
        up, self.down = powers(base, len(values) + 1)
        self.sums = np.zeros(len(values) + 1, np.uint64)
        np.cumsum(values * up[:-1], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.down[start] + (end - start).astype(np.uint64))


def byte_rolling(buf: np.ndarray) -> Rolling:
    return Rolling(_BYTE_VALUES[buf], _BASE)


def word_rolling(hashes: np.ndarray) -> Rolling:
    return Rolling(hashes, _WORD_BASE)


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a text or binary column; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_binary()), b"")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, off - off[0]


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = CHUNK) -> Iterator[pa.RecordBatch]:
    """Consecutive parts of the batches with about limit bytes of text each, at least one row."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(text))), 0)
        ends = np.cumsum(sizes.to_numpy(zero_copy_only=False).astype(np.int64))
        at, done = 0, 0
        while at < batch.num_rows:
            to = max(at + 1, int(np.searchsorted(ends, done + limit, "right")))
            yield batch.slice(at, to - at)
            at, done = to, int(ends[to - 1])


class Words:
    """The words of the rows of a flat text: maximal runs of bytes that the table calls word bytes."""

    def __init__(self, buf: np.ndarray, off: np.ndarray, table: np.ndarray):
        self.buf, self.off = buf, off
        inside = table[buf]
        full = off[:-1] < off[1:]
        before = np.zeros(len(buf) + 1, bool)
        before[1:] = inside
        before[off[:-1][full]] = False
        self.start = np.flatnonzero(inside & ~before[:-1])
        after = np.zeros(len(buf) + 1, bool)
        after[:-1] = inside
        after[off[1:][full]] = False
        self.end = np.flatnonzero(inside & ~after[1:]) + 1
        #: index of each row's first word, and one past the last
        self.row = np.searchsorted(self.start, off)

    def __len__(self) -> int:
        return len(self.start)

    def hashes(self) -> np.ndarray:
        return byte_rolling(self.buf).of(self.start, self.end)

    def row_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.off) - 1), np.diff(self.row))

    def text(self, i: int) -> bytes:
        return self.buf[self.start[i] : self.end[i]].tobytes()


def shared_dir(spark: SparkSession) -> str:
    """A fresh folder under the session's checkpoint folder; a temporary one is set only where there is none and all runs
    on one machine. On a cluster a session without spark.checkpoint.dir is an error: no folder would be shared."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        where = spark.conf.get("spark.checkpoint.dir", None)
        if not where and not re.match(r"local($|\[)", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(where or tempfile.mkdtemp(prefix="checkpoints-"))
    return f"{sc.getCheckpointDir()}/{uuid.uuid4().hex}"


def staged(df: DataFrame) -> DataFrame:
    """The rows, written once to the shared folder and read again: later steps do not recompute them."""
    spark, path = df.sparkSession, shared_dir(df.sparkSession)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete written tables that nothing reads any more, to bound the space of a long job."""
    for df in tables:
        jvm, conf = df.sparkSession._jvm, df.sparkSession._jsc.hadoopConfiguration()
        where = jvm.org.apache.hadoop.fs.Path(df.staged_at)
        where.getFileSystem(conf).delete(where, True)


#: Rows of one Arrow batch: bounds what a Python worker and its executor hold of long texts at once.
BATCH_ROWS = 4000
#: Bytes of one Arrow batch on its way to a worker, a single longer row excepted.
BATCH_BYTES = 4 << 20


def bounded_batches(spark: SparkSession) -> None:
    """Arrow batches of at most BATCH_ROWS rows and BATCH_BYTES bytes from here on, where the session allows more."""
    for name, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS), ("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)):
        now = spark.conf.get(name).rstrip("b")
        if not now.isdigit() or not 0 < int(now) <= most:
            spark.conf.set(name, str(most))


def sequential_columns(df: DataFrame, need: dict[str, str]) -> DataFrame:
    """Only the named columns, cast; extra columns of the input never reach an operator."""
    bounded_batches(df.sparkSession)
    return df.select(*[df[c].cast(t).alias(c) for c, t in need.items()])


def total_bytes(df: DataFrame, column: str = "text") -> int:
    """Bytes of a text column, for partition counts that follow the input."""
    from pyspark.sql import functions as F

    return int(df.agg(F.coalesce(F.sum(F.octet_length(column)), F.lit(0))).first()[0])


def grouped(batches: Iterator[pa.RecordBatch], keys: int, limit: int | None = None) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Whole groups of batches that are sorted by their first columns, as tables with the groups' starts.

    With a limit, a group of more rows comes in pieces, so memory does not follow the largest group.
    """
    held: list[pa.RecordBatch] = []

    def starts(t: pa.Table) -> np.ndarray:
        change = np.zeros(t.num_rows, bool)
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
        at = starts(t)
        if len(at) > 1:
            yield t.slice(0, int(at[-1])), at[:-1]
            held = t.slice(int(at[-1])).to_batches()
        elif limit and t.num_rows >= limit:
            yield t, at
            held = []
    if held:
        t = pa.Table.from_batches(held)
        yield t, starts(t)


#: Bits of a set filter: its size never follows the data. Beyond some ten million ids it just filters less.
FILTER_BITS = 1 << 25


def id_filter(ids: DataFrame) -> np.ndarray:
    """A Bloom filter (packed bits, two probes) of a long column, built by partial bitmaps; at most FILTER_BITS bits."""
    from pyspark.sql import functions as F

    name = ids.columns[0]
    places = ids.select(F.explode(F.array(*[F.pmod(F.xxhash64(F.lit(k), F.col(name)), F.lit(FILTER_BITS)) for k in (1, 2)])).alias("p"))
    # one row for each 64 KB block of the bitmap that is not empty
    blocks = places.select((F.col("p") / (1 << 19)).cast("int").alias("block"), (F.col("p") % (1 << 19)).cast("int").alias("bit")).repartition("block").sortWithinPartitions("block")

    def run(batches):
        bits, now = None, None
        for table in batches:
            block, bit = table.column(0).to_numpy(), table.column(1).to_numpy()
            for b in np.unique(block):
                if b != now:
                    if bits is not None:
                        yield pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), pa.array([np.packbits(bits).tobytes()], pa.binary())], ["block", "bits"])
                    bits, now = np.zeros(1 << 19, np.uint8), b
                bits[bit[block == b]] = 1
        if bits is not None:
            yield pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), pa.array([np.packbits(bits).tobytes()], pa.binary())], ["block", "bits"])

    out = np.zeros(FILTER_BITS // 8, np.uint8)
    for r in blocks.mapInArrow(run, "block int, bits binary").collect():  # FILTER_BITS bits at most
        out[r[0] << 16 : (r[0] + 1) << 16] = np.frombuffer(bytes(r[1]), np.uint8)
    return out


def parted(df: DataFrame, column: str, ids: DataFrame, then=None, schema: str | None = None) -> tuple[DataFrame, DataFrame]:
    """Rows whose column is surely not among ids, and the rest, which may be; a join of the rest alone settles it.

    then: a function of batches that the first kind goes through in the same Python worker, with the schema of its output.
    """
    from pyspark.sql import functions as F

    shared = df.sparkSession.sparkContext.broadcast(id_filter(ids))
    probes = df.select("*", *[F.pmod(F.xxhash64(F.lit(k), F.col(column)), F.lit(FILTER_BITS)).alias(f"__p{k}") for k in (1, 2)])
    names = df.columns

    def keep(wanted: bool, then=None):
        def run(batches):
            kept = some(batches)
            yield from then(kept) if then else kept

        def some(batches):
            bits = shared.value
            for batch in batches:
                n = batch.num_columns
                hit = np.ones(batch.num_rows, bool)
                for k in (n - 2, n - 1):
                    p = batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64)
                    hit &= (bits[p >> 3] >> (7 - (p & 7)).astype(np.uint8) & 1).astype(bool)
                yield pa.RecordBatch.from_arrays([batch.column(i) for i in range(n - 2)], names).filter(pa.array(hit == wanted))

        return run

    return probes.mapInArrow(keep(False, then), schema or df.schema), probes.mapInArrow(keep(True), df.schema)


def without(df: DataFrame, column: str, ids: DataFrame) -> DataFrame:
    """df less the rows whose column is among ids (a one-column table of distinct values); only likely ones are shuffled."""
    clear, likely = parted(df, column, ids)
    return clear.unionByName(likely.join(ids.toDF(column), column, "left_anti").select(*df.columns))


def among(df: DataFrame, column: str, ids: DataFrame) -> DataFrame:
    """The rows of df whose column is among ids (distinct); only likely ones are shuffled."""
    return parted(df, column, ids)[1].join(ids.toDF(column), column, "left_semi").select(*df.columns)
