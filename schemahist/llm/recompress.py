"""Substring dedup by recompression of word sequences.

Each text's words are parsed in rounds. A round first names runs of equal symbols, then names adjacent pairs whose
first symbol is in one half of the alphabet and whose second is in the other. Names and halves are functions of the
symbols alone (fingerprints), hence global: every task names alike and no dictionary is exchanged. Equal substrings so
get equal interior symbols; each symbol carries the range of words that its naming depended on. Symbols with narrow
ranges serve as anchors: a window picks the one with the smallest name among those that its own words determine.
Shared names reveal repeats, equal spans settle them, and windows under one name with different spans are compared by
the fingerprint of their words, under the name of their anchor.

Removal: each word covered by a window whose word sequence also starts in a document with a smaller doc_id.
Defined cases: null and wordless texts have no words; texts shorter than a window lose nothing; rows that repeat a
doc_id are one document for that comparison (none is earlier) and lose the union of what each loses; rows without
doc_id are kept whole; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import anchors as an
from schemahist.llm import textkit as tk

WIDTH, ROUNDS, LEFT, RIGHT = 50, 3, 8, 12
FAR = 1 << 40
#: Bytes of text in which spans are settled before they are dealt out.
SLICE = 2 << 20
ROWS = "name long, span long, doc long, s long, n long, done boolean"


def parse(hashes: np.ndarray, row: np.ndarray, rounds: int = ROUNDS):
    """name, start, low, high of the symbols after the rounds; low and high bound the words the naming depended on.

    A symbol at the edge of a text depends on the edge, so its range is unbounded there.
    """
    name, start = tk.mix(hashes), np.arange(len(hashes))
    low, high = start.copy(), start + 1
    for level in range(rounds):
        salt = np.uint64(0x5851F42D4C957F2D * (level + 1) & 0xFFFFFFFFFFFFFFFF)
        joined = np.zeros(len(name) + 1, bool)
        joined[1:-1] = row[1:] == row[:-1]
        before, after = np.full(len(name), -FAR), np.full(len(name), FAR)
        before[joined[:-1]] = low[:-1][joined[1:-1]]
        after[joined[1:]] = high[1:][joined[1:-1]]
        # runs of equal symbols
        head = ~joined[:-1]
        head[1:] |= name[1:] != name[:-1]
        at = np.flatnonzero(head)
        length = np.diff(np.append(at, len(name)))
        last = at + length - 1
        name = np.where(length > 1, tk.mix(name[at] + length.astype(np.uint64) * salt), name[at])
        start, row, low, high = start[at], row[at], before[at], after[last]
        # pairs across the two halves of the alphabet
        first = (tk.mix(name ^ salt) & np.uint64(1)).astype(bool)
        same = np.zeros(len(name) + 1, bool)
        same[1:-1] = row[1:] == row[:-1]
        pair = np.zeros(len(name), bool)
        pair[:-1] = first[:-1] & ~first[1:] & same[1:-1]
        second = np.zeros(len(name), bool)
        second[1:] = pair[:-1]
        before, after = np.full(len(name), -FAR), np.full(len(name), FAR)
        before[same[:-1]] = low[:-1][same[1:-1]]
        after[same[1:]] = high[1:][same[1:-1]]
        lo = np.where(first, low, np.minimum(low, before))
        hi = np.where(first, np.maximum(high, after), high)
        p = np.flatnonzero(pair)
        lo[p], hi[p] = low[p], high[p + 1]
        name[p] = tk.mix(name[p] * np.uint64(0x9E3779B97F4A7C15) + (name[p + 1] ^ salt))
        keep = ~second
        name, start, row, low, high = name[keep], start[keep], row[keep], lo[keep], hi[keep]
    return name, start, low, high


def anchored(words: tk.Words, width: int):
    """first, n, row, name and span key of each span of windows of the words."""
    hashes, row = words.hashes(), words.row_of()
    rolling = tk.word_rolling(hashes)
    symbol, start, low, high = parse(hashes, row)
    near = (start - low <= LEFT) & (high - start <= RIGHT)
    priority = np.full(len(hashes), an.NONE, np.uint64)
    priority[start[near]] = tk.mix(symbol[near])
    first, n, anchor, doc = an.spans(priority, words.row, width, LEFT, width - RIGHT)
    free = anchor < 0
    inside = np.where(free, first, anchor - LEFT)
    name = rolling.of(inside, np.where(free, first + width, anchor + RIGHT))
    span = rolling.of(first, first + n + width - 1)
    span = tk.mix(span + (np.where(free, 0, anchor - first) * 1024 + n).astype(np.uint64))
    return first, n, doc, name.view(np.int64), span.view(np.int64)


def _named(width: int):
    def run(batches):
        for part in tk.slices(batches, limit=SLICE):
            buf, off = tk.flat(part.column(1))
            words = tk.Words(buf, off, tk.PLAIN_WORD)
            if not len(words):
                continue
            first, n, row, name, span = anchored(words, width)
            doc, at = part.column(0).to_numpy(zero_copy_only=False)[row], first - words.row[row]
            later = an.later_copies(name, span, doc)
            s, e, r = an.merged(at[later], (at + n + width - 1)[later], row[later])
            own = part.column(0).to_numpy(zero_copy_only=False)[r]
            yield an.batch(name=own, span=own, doc=own, s=s, n=e - s, done=np.ones(len(s), bool))
            left = ~later
            yield an.batch(name=name[left], span=span[left], doc=doc[left], s=at[left], n=n[left], done=np.zeros(left.sum(), bool))

    return run


def _settled(width: int):
    """From spans sorted by name, span, doc: the words removed as whole spans, and first spans whose windows are open."""

    def run(batches):
        name_before = span_before = least_before = None
        for table, _ in tk.grouped(batches, 1, limit=an.PIECE):
            name, span, doc, s, n = (table.column(c).to_numpy() for c in ("name", "span", "doc", "s", "n"))
            _, starts = an.groups_of(name, span)  # the input is sorted: groups stand in order
            change = np.ones(len(name), bool)
            change[1:] = (name[1:] != name[:-1]) | (span[1:] != span[:-1])
            starts = np.flatnonzero(change)
            least = np.repeat(np.minimum.reduceat(doc, starts), np.diff(np.append(starts, len(name))))
            whole = name[0] != name_before and len(name) < an.PIECE
            if name[0] == name_before and span[0] == span_before:
                same = (name == name[0]) & (span == span[0])
                least = np.where(same, np.minimum(least, least_before), least)
            name_before, span_before, least_before = name[-1], span[-1], least[-1]
            later = doc > least
            # names with one span only have nothing to compare; pieces of a large name take part as a whole
            heads, at = np.unique(name[starts], return_counts=True)
            several = np.isin(name, heads[at > 1]) | (not whole)
            open_ = ~later & several
            yield an.batch(name=name[later], span=span[later], doc=doc[later], s=s[later], n=(n + width - 1)[later], done=np.ones(later.sum(), bool))
            yield an.batch(name=name[open_], span=span[open_], doc=doc[open_], s=s[open_], n=n[open_], done=np.zeros(open_.sum(), bool))

    return run


def _windows(width: int):
    """Windows of open spans by their words; those repeated inside a slice are settled here."""

    def run(batches):
        for part in tk.slices(batches):
            buf, off = tk.flat(part.column(1))
            words = tk.Words(buf, off, tk.PLAIN_WORD)
            if not len(words):
                continue
            rolling = tk.word_rolling(words.hashes())
            spans = part.column(2)
            flat, count = spans.flatten(), spans.value_lengths().to_numpy(zero_copy_only=False)
            row = np.repeat(np.arange(len(count)), count)
            name, s, n = (flat.field(k).to_numpy(zero_copy_only=False) for k in range(3))
            owner = np.repeat(np.arange(len(n)), n)
            at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + s[owner]
            first = at + words.row[row[owner]]
            fits = first + width <= words.row[row[owner] + 1]
            owner, at, first = owner[fits], at[fits], first[fits]
            key = rolling.of(first, first + width).view(np.int64)
            doc = part.column(0).to_numpy(zero_copy_only=False)[row[owner]]
            later = an.later_copies(name[owner], key, doc)
            yield an.batch(name=name[owner], span=key, doc=doc, s=at, n=np.where(later, width, 1), done=later)

    return run


def removed(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc, s, e: word ranges to remove, possibly overlapping."""
    known = docs.filter("doc_id is not null and text is not null")
    rows = tk.staged(known.mapInArrow(_named(width), ROWS))
    settled = tk.staged(an.by_key(rows.filter("not done").drop("done"), "name", order=("span", "doc")).mapInArrow(_settled(width), ROWS))
    open_ = settled.filter("not done").groupBy(F.col("doc").alias("doc_id")).agg(F.collect_list(F.struct("name", "s", "n")).alias("spans"))
    windows = tk.staged(docs.join(open_, "doc_id").mapInArrow(_windows(width), ROWS))
    matched = an.by_key(windows.filter("not done").drop("done"), "name", "span", order=("doc",)).mapInArrow(_settled(width), ROWS)
    done = [x.filter("done").select("doc", "s", (F.col("s") + F.col("n")).alias("e")) for x in (rows, settled, windows, matched)]
    return done[0].unionByName(done[1]).unionByName(done[2]).unionByName(done[3])


def dedup(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc_id, n_words, n_removed, kept (kept words joined by one space) of every row."""
    return _result(docs, width, digest_only=False)


def digest(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    return _result(docs, width, digest_only=True)


def _result(docs: DataFrame, width: int, digest_only: bool) -> DataFrame:
    docs = an.listed(docs)
    last = "kept_sha256" if digest_only else "kept"

    def run(batches):
        for part in tk.slices(batches):
            out, total, gone = [], [], []
            for text, runs in zip(part.column(1).to_pylist(), an.run_arrays(part.column(2))):
                words = (text or "").encode().split()
                total.append(len(words))
                gone.append(int((runs[:, 1] - runs[:, 0]).sum()))
                for s, e in runs[::-1].tolist():
                    del words[s:e]
                kept = b" ".join(words)
                out.append(hashlib.sha256(kept).hexdigest() if digest_only else kept.decode())
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(out, pa.string())], ["doc_id", "n_words", "n_removed", last])

    return an.collected(removed(docs, width), docs).mapInArrow(run, f"doc_id long, n_words long, n_removed long, {last} string")


ORACLE = r"""
with w as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w from documents),
p as (select doc_id, i, sha256(array_to_string(w[i:i + 49], ' ')) as h from w, unnest(range(1, len(w) - 48)) as u(i) where len(w) >= 50),
f as (select h, min(doc_id) as first from p group by h),
r as (select distinct p.doc_id, i + k as i from p join f using (h), unnest(range(0, 50)) as u(k) where p.doc_id > f.first),
k as (select doc_id, list(i) as gone from r group by doc_id)
select w.doc_id, len(w.w)::bigint as n_words, coalesce(len(gone), 0)::bigint as n_removed,
  sha256(coalesce(array_to_string(case when gone is null then w.w else list_filter(w.w, lambda x, i: not list_contains(gone, i)) end, ' '), '')) as kept_sha256
from w left join k on w.doc_id = k.doc_id
"""
