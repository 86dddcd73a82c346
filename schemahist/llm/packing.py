"""Packing in the order of a space-filling curve.

Each text becomes token ids and a signed feature-hash vector of its words, projected to a few dimensions; its place
on a Hilbert curve through those dimensions is the sort key. Token counts alone are range-sorted by that key; running
totals give each document its place in one endless stream, which is cut every 1024 ids. Neighbours on the curve so
share sequences, and only the last sequence is short. Ids are cut once, by document, after their places are known.

Defined cases: null and empty texts are the end id alone; ties on the curve go by doc_id, and rows with one doc_id
are placed one after the other; an empty table gives no pieces.
"""

from __future__ import annotations

import base64
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk

LENGTH = 1024
DIMS, BITS = 4, 12
END_ID = 0


def vocabulary_path(name: str = "byte_bpe_50k.tiktoken") -> str:
    from schemahist import _tokenizer_assets

    return _tokenizer_assets.path(name)


_encodings: dict = {}


def encoding(path: str):
    """The byte-level vocabulary as an encoder; ids equal those of the JSON form of the same vocabulary."""
    if path not in _encodings:
        from schemahist import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _encodings[path] = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encodings[path]


def hilbert_key(cells: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Place on the Hilbert curve of points with integer coordinates below 2**bits (one row each), by the transpose method."""
    x = [cells[:, i].astype(np.int64) for i in range(cells.shape[1])]
    n, q = len(x), 1 << (bits - 1)
    while q > 1:
        p = q - 1
        for i in range(n):
            up = (x[i] & q) != 0
            t = np.where(up, 0, (x[0] ^ x[i]) & p)
            x[0] = np.where(up, x[0] ^ p, x[0] ^ t)
            if i:
                x[i] = x[i] ^ t
        q >>= 1
    for i in range(1, n):
        x[i] = x[i] ^ x[i - 1]
    t, q = np.zeros_like(x[0]), 1 << (bits - 1)
    while q > 1:
        t = np.where((x[n - 1] & q) != 0, t ^ (q - 1), t)
        q >>= 1
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(n):
            key = (key << 1) | (((x[i] ^ t) >> b) & 1)
    return key


def features(buf: np.ndarray, off: np.ndarray, dims: int = DIMS) -> np.ndarray:
    """Each row's words hashed to random signs, summed and scaled: a projection of its bag of words."""
    words = tk.Words(tk.LOWER[buf], off, tk.ALNUM_WORD)
    h = words.hashes()
    out = np.zeros((len(off) - 1, dims))
    n = np.maximum(np.diff(words.row), 1)
    for k in range(dims):
        sign = ((h >> np.uint64(8 * k)) & np.uint64(255)).astype(np.float64) - 127.5
        total = np.concatenate(([0.0], np.cumsum(sign)))
        out[:, k] = (total[words.row[1:]] - total[words.row[:-1]]) / (74.0 * np.sqrt(n))
    return out


def cells(vectors: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Coordinates on the grid; the squashing keeps every finite vector inside."""
    return np.clip(((np.tanh(vectors / 3) + 1) / 2 * (1 << bits)).astype(np.int64), 0, (1 << bits) - 1)


def tokenised(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, curve, n_ids, ids (unsigned 16-bit little-endian where the vocabulary allows, with the end id)."""
    docs = tk.sequential_columns(docs, {"doc_id": "long", "text": "string"})

    def run(batches):
        enc = encoding(path)
        wide = np.uint16 if enc.n_vocab <= 1 << 16 else np.uint32
        for part in tk.slices(batches):
            buf, off = tk.flat(part.column(1))
            key = hilbert_key(cells(features(buf, off)))
            ids = [np.array([*enc.encode_ordinary(t or ""), END_ID], wide) for t in part.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(key, pa.int64()), pa.array([len(x) for x in ids], pa.int64()), pa.array([x.tobytes() for x in ids], pa.binary()), pa.array([wide(0).itemsize] * len(ids), pa.int32())], ["doc_id", "curve", "n_ids", "ids", "width"])

    return docs.mapInArrow(run, "doc_id long, curve long, n_ids long, ids binary, width int")


def placed(tokens: DataFrame) -> DataFrame:
    """row, first: where each row's ids begin in the stream that follows the curve.

    Rows are range-sorted on the curve; the driver sees one total for each partition.
    """
    # the ranges are written once, so both passes below see the same partitions
    sort = tk.staged(tokens.select("row", "doc_id", "curve", "n_ids").repartitionByRange("curve", "doc_id", "row").sortWithinPartitions("curve", "doc_id", "row").withColumn("part", F.spark_partition_id()))
    totals = {r[0]: r[1] for r in sort.groupBy("part").agg(F.sum("n_ids")).collect()}
    base, before = {}, 0
    for p in sorted(totals):
        base[p], before = before, before + totals[p]

    from pyspark.sql import Window as W

    within = F.sum("n_ids").over(W.partitionBy("part").orderBy("curve", "doc_id", "row").rowsBetween(W.unboundedPreceding, 0)) - F.col("n_ids")
    starts = F.create_map(*[F.lit(x).cast("long") for kv in base.items() for x in kv]) if base else F.create_map(F.lit(0).cast("long"), F.lit(0).cast("long"))
    return sort.select("row", (within + starts[F.col("part").cast("long")]).alias("first"))


def pack(docs: DataFrame, path: str | None = None, length: int = LENGTH, with_ids: bool = True) -> DataFrame:
    """One row per piece: doc_id, start, length, doc_tokens, sequence_id, offset, ids_crc32 and, with_ids, ids (32-bit little-endian)."""
    tokens = tk.staged(tokenised(docs, path or vocabulary_path()).withColumn("row", F.monotonically_increasing_id()))
    joined = tokens.select("row", "doc_id", "ids", "width").join(placed(tokens), "row").select("doc_id", "ids", "width", "first")

    def run(batches):
        for batch in tk.slices(batches, "ids"):
            out: list[tuple] = []
            for doc, raw, width, first in zip(*(c.to_pylist() for c in batch.columns)):
                ids = np.frombuffer(raw, f"<u{width}").astype("<u4")
                at = 0
                while at < len(ids):
                    seq, offset = divmod(first + at, length)
                    n = min(length - offset, len(ids) - at)
                    own = ids[at : at + n].tobytes()
                    out.append((doc, at, n, zlib.crc32(own), len(ids), seq, offset, own if with_ids else None))
                    at += n
            columns = list(zip(*out)) or [[]] * 8
            yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in columns[:7]), pa.array(columns[7], pa.binary())], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids"])

    packed = joined.mapInArrow(run, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary")
    return packed if with_ids else packed.drop("ids")


def digest(docs: DataFrame) -> DataFrame:
    return pack(docs, with_ids=False)
