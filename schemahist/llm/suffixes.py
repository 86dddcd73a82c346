"""Substring dedup by suffix arrays and longest-previous-factor values.

Suffixes are not sorted for the whole corpus at once: windows of LEAST bytes pick anchors from their own content (the
smallest fingerprint of GRAM bytes inside), spans of windows meet under their anchor's name, and equal spans are settled
as wholes. Only where one name has different spans are their bytes fetched: these spans, a bounded batch at a time, are
joined with unique separators, their suffix array is built by prefix doubling, and the longest previous factor of every
window start is taken from the nearest smaller positions before and after it in suffix order. A window start with a
previous factor of WIDTH bytes has an earlier copy, and its source is marked as well. A name whose spans exceed the
batch bound takes the exact way of one fingerprint per window instead.

Strings shorter than WIDTH that repeat are reported, not removed: anchors are those of windows of LEAST bytes, spans carry
on to the WIDTH bytes of their last start or to the end of their text, and n_repeated counts the bytes covered by strings
of LEAST bytes that also start elsewhere.

Two modes: "every" removes each byte covered by a repeated window, all copies alike; "later" keeps the first copy, in
the order of (doc_id, place), and removes later ones. Both judge windows on the input.
Defined cases: null is the empty text; texts shorter than a window lose nothing; rows that repeat a doc_id with its text
are separate copies of each other for "every" and one copy for "later"; with other texts, what one loses the other loses
in the same places; rows without doc_id neither match nor change; an empty table gives no rows. In text output a
removal that cuts a character drops the cut rest of it.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import anchors as an
from schemahist.llm import textkit as tk

WIDTH, LEAST, GRAM = 400, 256, 128
SLICE = 2 << 20
#: Bytes of spans in one suffix array, and of one name's spans before its windows are compared by fingerprint.
BATCH, LARGE = 1 << 17, 4 << 20
ROWS = "name long, span long, row long, s long, n long, kind int"
#: DONE and SHORT rows are ranges of n bytes; in others n is the number of window starts, plus CUT for each byte that the end of the text takes off.
DONE, LONE, MANY, SHORT, WINDOW = range(5)
CUT = 1 << 20


def suffix_order(text: np.ndarray, upto: int):
    """Suffix array of a sequence of numbers by prefix doubling, and the ranks of prefixes of length 1, 2, 4, ... <= upto.

    Numbers below 2**15 are packed by four, so that doubling begins at 4; ranks of 1 and 2 are then the numbers and their pairs.
    Suffixes whose ranked prefixes are equal come in any order.
    """
    n = len(text)
    if n and 0 <= text.min() and text.max() < (1 << 15) - 1 and upto >= 4:
        pairs = (text + 1) << 15
        pairs[: n - 1] += text[1:] + 1
        key = pairs << 30
        key[: max(n - 2, 0)] += pairs[2:]
        ranks, length = [text.astype(np.int32), pairs.astype(np.int32)], 4
    else:
        key, ranks, length = text, [], 1
    rank = np.unique(key, return_inverse=True)[1].astype(np.int64)
    ranks.append(rank.astype(np.int32))
    while True:
        ahead = np.full(n, 0, np.int64)
        ahead[: max(n - length, 0)] = rank[length:] + 1
        key = rank * (n + 2) + ahead
        order = np.argsort(key)
        sorted_key = key[order]
        fresh = np.zeros(n, np.int64)
        fresh[order] = np.concatenate(([0], np.cumsum(sorted_key[1:] != sorted_key[:-1])))
        rank, length = fresh, length * 2
        if length <= upto:
            ranks.append(rank.astype(np.int32))
        if length > upto or rank.max() == n - 1 or length >= n:
            return order, ranks


def common_prefix(a: np.ndarray, b: np.ndarray, ranks: list[np.ndarray]) -> np.ndarray:
    """Length of the common prefix of suffixes a and b, counted up to the sum of the ranked lengths."""
    n, out = len(ranks[0]), np.zeros(len(a), np.int64)
    for level in range(len(ranks) - 1, -1, -1):
        step = 1 << level
        x, y = a + out, b + out
        fits = (x + step <= n) & (y + step <= n)
        same = np.zeros(len(a), bool)
        same[fits] = ranks[level][x[fits]] == ranks[level][y[fits]]
        out += step * same
    return out


def nearest_smaller(values: np.ndarray) -> np.ndarray:
    """Index of the nearest earlier smaller value, -1 without one: all pointers jump at once until each rests."""
    at = np.arange(len(values)) - 1
    while True:
        high = np.flatnonzero(at >= 0)
        high = high[values[at[high]] > values[high]]
        if not len(high):
            return at
        at[high] = at[at[high]]


def longest_previous(text: np.ndarray, starts: np.ndarray, upto: int):
    """For each of the start positions the longest common prefix, up to about 2 * upto, with an earlier start, and that start (-1: none)."""
    order, ranks = suffix_order(text, upto)
    is_start = np.zeros(len(text), bool)
    is_start[starts] = True
    sa = order[is_start[order]]
    psv = nearest_smaller(sa)
    nsv = len(sa) - 1 - nearest_smaller(sa[::-1])[::-1]
    best, source = np.zeros(len(text), np.int64), np.full(len(text), -1)
    for near, has in ((psv, psv >= 0), (nsv, nsv < len(sa))):
        i = np.flatnonzero(has)
        lcp = common_prefix(sa[i], sa[near[i]], ranks)
        better = lcp > best[sa[i]]
        best[sa[i][better]] = lcp[better]
        source[sa[i][better]] = sa[near[i][better]]
    return best[starts], source[starts]


def repeated_starts(pieces: list[bytes], counts: np.ndarray, width: int):
    """Start positions in the pieces (counts[i] first positions of piece i): longest prefix (up to about 2 * width) shared with another start, whether width bytes with an earlier one."""
    lengths = np.array([len(p) for p in pieces])
    text = np.zeros(int((lengths + 1).sum()), np.int64)
    base = np.cumsum(lengths + 1) - lengths - 1
    for i, (b, p) in enumerate(zip(base.tolist(), pieces)):
        text[b : b + len(p)] = np.frombuffer(p, np.uint8)
        text[b + len(p)] = 256 + i
    owner = np.repeat(np.arange(len(counts)), counts)
    starts = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts) + base[owner]
    longest, source = longest_previous(text, starts, width)
    shared = np.zeros(len(text), np.int64)
    shared[starts] = longest
    found = source >= 0
    np.maximum.at(shared, source[found], longest[found])
    return owner, starts - base[owner], shared[starts], longest >= width


def _named(width: int, least: int, every: bool):
    def run(batches):
        for part in tk.slices(batches, limit=SLICE):
            buf, off = tk.flat(part.column(1))
            if len(buf) < least:
                continue
            rolling = tk.byte_rolling(buf)
            n = len(buf) - GRAM + 1
            at = np.arange(n)
            gram = rolling.of(at, at + GRAM)
            priority = np.full(len(buf), an.NONE, np.uint64)
            priority[:n] = gram - (gram == an.NONE)
            first, count, anchor, doc = an.spans(priority, off, least, 0, least - GRAM)
            del priority, at
            name = gram[anchor]
            stop = np.minimum(first + count + width - 1, off[doc + 1])
            span = tk.mix(rolling.of(first, stop) + ((anchor - first) * 1024 + count).astype(np.uint64)).view(np.int64)
            name, row, at = name.view(np.int64), part.column(0).to_numpy()[doc], first - off[doc]
            order, starts = an.groups_of(name, span)
            size = np.diff(np.append(starts, len(order)))
            if not every:  # in the order of (row, place) the first of each group stays
                order = np.lexsort((at, row, span, name))
            many = np.zeros(len(order), bool)
            many[order] = np.repeat(size > 1, size)
            if not every:
                many[order[starts]] = False
            size_in_bytes = stop - first
            for kind, k in ((DONE, many & (size_in_bytes >= width)), (SHORT, many & (size_in_bytes < width))):
                s, e, r = an.merged(at[k], (at + size_in_bytes)[k], doc[k])
                own = part.column(0).to_numpy()[r]
                yield an.batch(name=own, span=own, row=own, s=s, n=e - s, kind=np.full(len(s), kind, np.int32))
            one = order[starts]  # one row of each distinct span goes on
            n = count + (first + count + width - 1 - stop) * CUT
            yield an.batch(name=name[one], span=span[one], row=row[one], s=at[one], n=n[one], kind=np.where((size > 1) & every, MANY, LONE).astype(np.int32))

    return run


def _settled(width: int, windows: bool, every: bool):
    """From spans sorted by name and span: lone rows whose span has another row are done; names with several spans stay open."""

    def run(batches):
        before, first_held = None, None
        for table, _ in tk.grouped(batches, 2 if windows else 1, limit=an.PIECE):
            name, span, row, s, n, kind = (table.column(c).to_numpy() for c in ("name", "span", "row", "s", "n", "kind"))
            change = np.ones(len(name), bool)
            change[1:] = (name[1:] != name[:-1]) | (span[1:] != span[:-1])
            starts = np.flatnonzero(change)
            size = np.diff(np.append(starts, len(name)))
            twice = np.logical_or.reduceat(kind == MANY, starts) | (size > 1)
            key = (name[0], span[0])
            goes_on = before == key
            # the first name of a piece may have begun in earlier pieces, whose spans went on: so do its own
            rest = before is not None and before[0] == key[0]
            if goes_on:  # a span cut into pieces has other rows, also its first one that was held back
                twice[0] = True
                if first_held is not None and every:
                    yield an.batch(**first_held)
            first_held = None
            before = (name[-1], span[-1])
            repeated = np.repeat(twice, size)
            done = repeated & (kind == LONE)
            if not every:
                done[starts[1:] if goes_on else starts] = False
            length = n % CUT + width - 1 - n // CUT
            settled = np.where(length >= width, DONE, SHORT).astype(np.int32)
            yield an.batch(name=name[done], span=span[done], row=row[done], s=s[done], n=length[done], kind=settled[done])
            if len(name) >= an.PIECE and not repeated[-1]:
                k = slice(len(name) - 1, None)
                first_held = {"name": name[k], "span": span[k], "row": row[k], "s": s[k], "n": length[k], "kind": settled[k]}
            if windows:
                continue
            heads, where, at = np.unique(name[starts], return_inverse=True, return_counts=True)
            lone = np.zeros(len(heads), bool)
            np.logical_or.at(lone, where, ~twice)
            several = ((at > 1) & (lone | (not every)))[where] | (len(name) >= an.PIECE) | (rest & (name[starts] == name[0]))
            rep = starts[several]
            yield an.batch(name=name[rep], span=span[rep], row=row[rep], s=s[rep], n=n[rep], kind=np.where(twice[several] & every, MANY, LONE).astype(np.int32))

    return run


def _cut(width: int):
    """The bytes of each open span."""

    def run(batches):
        for part in tk.slices(batches):
            buf, off = tk.flat(part.column(1))
            out = {k: [] for k in ("name", "row", "s", "n", "kind", "bytes")}
            for i, (row, spans) in enumerate(zip(part.column(0).to_pylist(), part.column(2).to_pylist())):
                for x in spans:
                    a, n = off[i] + x["s"], x["n"] % CUT
                    end = a + n + width - 1 - x["n"] // CUT
                    if end > off[i + 1]:
                        continue
                    for k, v in (("name", x["name"]), ("row", row), ("s", x["s"]), ("n", n), ("kind", x["kind"]), ("bytes", buf[a:end].tobytes())):
                        out[k].append(v)
            yield an.batch(**{k: pa.array(v, pa.binary() if k == "bytes" else pa.int32() if k == "kind" else pa.int64()) for k, v in out.items()})

    return run


def _sorted_out(width: int, least: int, every: bool):
    """Open spans, sorted by name: repeated windows by suffix arrays; of names beyond LARGE one row for each window."""

    def solve(names, rows, s, n, kinds, pieces):
        owner, at, shared, later = repeated_starts(pieces, np.array(n), width)
        lone = np.array(kinds)[owner] == LONE
        for kind, size, hit in ((DONE, width, (shared >= width if every else later) & lone), (SHORT, least, (shared >= least) & lone & (least < width))):
            start, end, i = an.merged(at[hit], at[hit] + size, owner[hit])
            yield an.batch(name=np.array(names)[i], span=np.zeros(len(i), np.int64), row=np.array(rows)[i], s=start + np.array(s)[i], n=end - start, kind=np.full(len(i), kind, np.int32))

    def listed(names, rows, s, n, kinds, pieces):
        for name, row, a, m, kind, piece in zip(names, rows, s, n, kinds, pieces):
            rolling = tk.byte_rolling(np.frombuffer(piece, np.uint8))
            for size in sorted({least, width}):
                at = np.arange(min(m, len(piece) - size + 1))
                yield an.batch(name=np.full(len(at), name), span=rolling.of(at, at + size).view(np.int64), row=np.full(len(at), row), s=a + at, n=np.full(len(at), 1 + (width - size) * CUT), kind=np.full(len(at), WINDOW + kind, np.int32))

    def run(batches):
        held, size, large = [[] for _ in range(6)], 0, None
        name_at = name_size = 0

        def flush(upto):
            nonlocal held, size
            first, held = [x[:upto] for x in held], [x[upto:] for x in held]
            size = sum(map(len, held[5]))
            return first

        for batch in batches:
            for item in zip(*(batch.column(k).to_pylist() for k in range(6))):
                if held[0] and item[0] != held[0][-1]:
                    if size >= BATCH:
                        yield from solve(*flush(len(held[0])))
                    name_at, name_size = len(held[0]), 0
                if item[0] == large:
                    yield from listed(*([x] for x in item))
                    continue
                large = None
                for x, v in zip(held, item):
                    x.append(v)
                size += len(item[5])
                name_size += len(item[5])
                if name_size > LARGE:
                    if name_at:
                        yield from solve(*flush(name_at))
                    yield from listed(*flush(len(held[0])))
                    large, name_at, name_size = item[0], 0, 0
        if held[0]:
            yield from solve(*held)

    return run


def _fold(kind_rows: DataFrame) -> DataFrame:
    return kind_rows.withColumn("kind", (F.col("kind") - WINDOW).cast("int"))


def removed(rows_of_text: DataFrame, width: int = WIDTH, mode: str = "every", least: int | None = None) -> DataFrame:
    """row, s, e, short: byte ranges covered by repeated windows, possibly overlapping; short ones are those of least bytes only. Input: row, text."""
    every, least = {"every": True, "later": False}[mode], least or width
    going_on = F.col("kind").isin(LONE, MANY)
    rows = tk.staged(rows_of_text.mapInArrow(_named(width, least, every), ROWS))
    settled = tk.staged(an.by_key(rows.filter(going_on), "name", order=("span", "row", "s")).mapInArrow(_settled(width, False, every), ROWS))
    open_ = settled.filter(going_on).groupBy("row").agg(F.collect_list(F.struct("name", "s", "n", "kind")).alias("spans"))
    pieces = rows_of_text.join(open_, "row").mapInArrow(_cut(width), "name long, row long, s long, n long, kind int, bytes binary")
    judged = tk.staged(an.by_key(pieces, "name", order=("row", "s")).mapInArrow(_sorted_out(width, least, every), ROWS))
    windows = _fold(judged.filter(F.col("kind") > WINDOW))
    matched = an.by_key(windows, "name", "span", order=("row", "s")).mapInArrow(_settled(width, True, every), ROWS)
    done = [x.filter(F.col("kind").isin(DONE, SHORT)).select("row", "s", (F.col("s") + F.col("n")).alias("e"), (F.col("kind") == SHORT).alias("short")) for x in (rows, settled, judged, matched)]
    return done[0].unionByName(done[1]).unionByName(done[2]).unionByName(done[3])


def digest(docs: DataFrame, width: int = WIDTH, least: int = LEAST) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_repeated of every row; every repeated string of width bytes is removed."""
    return _result(docs, width, digest_only=True, least=min(least, width))


def dedup(docs: DataFrame, width: int = WIDTH, mode: str = "later") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (the remaining text) of every row."""
    return _result(docs, width, digest_only=False, mode=mode)


def _result(docs: DataFrame, width: int, digest_only: bool, mode: str = "every", least: int | None = None) -> DataFrame:
    docs = an.listed(docs)
    last = "kept_sha256" if digest_only else "kept"

    def run(batches):
        for part in tk.slices(batches):
            buf, off = tk.flat(part.column(1))
            out, gone, spans, repeated = [], [], [], []
            long_enough = ~part.column(2).values.field("short").to_numpy(zero_copy_only=False).astype(bool)
            if least:
                size = np.diff(off)
                repeated.append(pa.array([int(np.diff(np.minimum(x, n)).sum()) for x, n in zip(an.run_arrays(part.column(2)), size.tolist())], pa.int64()))
            for i, runs in enumerate(an.run_arrays(part.column(2), long_enough)):
                raw, at, kept = memoryview(buf[off[i] : off[i + 1]].tobytes()), 0, []
                for s, e in runs.tolist():
                    kept.append(raw[at:s])
                    at = e
                whole = b"".join([*kept, raw[at:]])
                gone.append(len(raw) - len(whole))
                spans.append(len(runs))
                out.append(hashlib.sha256(whole).hexdigest() if digest_only else whole.decode(errors="ignore"))
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(np.diff(off), pa.int64()), pa.array(gone, pa.int64()), pa.array(spans, pa.int64()), pa.array(out, pa.string()), *repeated], ["doc_id", "n_bytes", "n_removed", "n_spans", last, *["n_repeated"] * len(repeated)])

    texts = docs.filter("doc_id is not null and text is not null").select(F.col("doc_id").alias("row"), "text")
    done = removed(texts, width, mode, least).withColumnRenamed("row", "doc")
    more = ", n_repeated long" if least else ""
    return an.collected(done, docs, "short").mapInArrow(run, f"doc_id long, n_bytes long, n_removed long, n_spans long, {last} string{more}")
