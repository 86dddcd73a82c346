"""What the two substring operators share: from windows to anchors, and from equal spans to removed runs.

Every window of W consecutive symbols picks one anchor position from its own content alone, so equal windows pick
the same relative anchor. Consecutive windows with one anchor form a span. A span's name is a fingerprint of the
context that all its windows have in common, its span key one of the whole span. Equal windows therefore meet under one
name; equal spans are settled as a whole, and only names with several different spans need their windows compared.
Rows are settled first inside each slice of a map task, so a passage that very many documents share sends few rows on.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk

NONE = np.uint64(0xFFFFFFFFFFFFFFFF)
PIECE = 1 << 18


def sliding_minimum(keys: np.ndarray, m: int) -> np.ndarray:
    """Minimum of keys[i : i + m] for every i with a full range, by block prefixes and suffixes."""
    n = len(keys)
    if n < m:
        return np.zeros(0, keys.dtype)
    padded = np.full(-(-n // m) * m, NONE, np.uint64)
    padded[:n] = keys
    blocks = padded.reshape(-1, m)
    before = np.minimum.accumulate(blocks, axis=1).ravel()
    after = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(after[: n - m + 1], before[m - 1 : n])


def spans(priority: np.ndarray, bounds: np.ndarray, width: int, low: int, high: int):
    """first window, number of windows, anchor (-1: none) and row of each span.

    priority: uint64 per position, NONE where no anchor may be; the anchor of the window at p is the leftmost smallest
    of p + low .. p + high. A window without any is a span of its own.
    """
    size = np.maximum(np.diff(bounds) - width + 1, 0)
    row = np.repeat(np.arange(len(size)), size)
    p = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + bounds[:-1][row]
    if not len(p):
        e = np.zeros(0, np.int64)
        return e, e, e, e
    keys = (priority & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(priority), dtype=np.uint64)
    keys[priority == NONE] = NONE
    best = sliding_minimum(keys, high - low + 1)[p + low]
    anchor = np.where(best == NONE, -1, (best & np.uint64(0xFFFFFFFF)).astype(np.int64))
    new = np.ones(len(p), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (row[1:] != row[:-1]) | (anchor[1:] < 0)
    at = np.flatnonzero(new)
    return p[at], np.diff(np.append(at, len(p))), anchor[at], row[at]


def groups_of(*keys: np.ndarray):
    """Order that sorts by the keys, and the start of each group of equal keys in it."""
    order = np.lexsort(keys[::-1])
    new = np.ones(len(order), bool)
    if len(order):
        new[1:] = False
        for k in keys:
            s = k[order]
            new[1:] |= s[1:] != s[:-1]
    return order, np.flatnonzero(new)


def later_copies(name: np.ndarray, span: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Which rows share name and span with a row of a smaller doc."""
    order, starts = groups_of(name, span)
    if not len(order):
        return np.zeros(0, bool)
    least = np.minimum.reduceat(doc[order], starts)
    out = np.zeros(len(order), bool)
    out[order] = doc[order] > np.repeat(least, np.diff(np.append(starts, len(order))))
    return out


def merged(start: np.ndarray, end: np.ndarray, row: np.ndarray):
    """Union of ranges per row, as (start, end, row) of maximal runs; touching ranges join."""
    if not len(start):
        return start, end, row
    order = np.lexsort((start, row))
    start, end, row = start[order], end[order], row[order]
    reach = end.copy()
    # rows are shifted apart so that one running maximum serves all of them
    shift = row * (int(end.max()) + 1)
    reach = np.maximum.accumulate(end + shift) - shift
    new = np.ones(len(start), bool)
    new[1:] = (row[1:] != row[:-1]) | (start[1:] > reach[:-1])
    at = np.flatnonzero(new)
    return start[at], np.maximum.reduceat(end, at), row[at]


def batch(**columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c) for c in columns.values()], list(columns))


def collected(done: DataFrame, docs: DataFrame, *more: str) -> DataFrame:
    """Every row of docs with its removed ranges: doc_id, text, runs array<struct<s, e>>; done: doc, s, e, and more columns for the struct."""
    runs = done.groupBy(F.col("doc").alias("doc_id")).agg(F.collect_list(F.struct("s", "e", *more)).alias("runs"))
    return docs.join(runs, "doc_id", "left")


def run_arrays(column: pa.Array, chosen: np.ndarray | None = None) -> list[np.ndarray]:
    """Sorted disjoint runs of each row of a collected column, as arrays of two columns; of the chosen ranges only, if given."""
    offsets = column.offsets.to_numpy() if len(column) else np.zeros(1, np.int32)
    flat = column.values
    s, e = (flat.field(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (0, 1))
    lengths = np.where(column.is_valid().to_numpy(zero_copy_only=False), np.diff(offsets), 0) if len(column) else np.zeros(0, np.int64)
    row = np.repeat(np.arange(len(column)), lengths)
    pick = np.concatenate([np.arange(a, a + n) for a, n in zip(offsets, lengths)]).astype(np.int64) if len(row) else np.zeros(0, np.int64)
    if chosen is not None:
        row, pick = row[chosen[pick]], pick[chosen[pick]]
    a, b, r = merged(s[pick], e[pick], row)
    cut = np.searchsorted(r, np.arange(len(column) + 1))
    return [np.stack([a[i:j], b[i:j]], axis=1) for i, j in zip(cut, cut[1:])]


def by_key(rows: DataFrame, *keys: str, order: tuple[str, ...] = ()) -> DataFrame:
    return rows.repartition(*keys).sortWithinPartitions(*keys, *order)


def listed(docs: DataFrame) -> DataFrame:
    return tk.sequential_columns(docs, {"doc_id": "long", "text": "string"})
