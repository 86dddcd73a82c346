"""Benchmark decontamination with a generalised suffix automaton.

The test items are normalised to words and inserted into one suffix automaton. Document words stream through it;
wherever the longest match reaches the window length, the words of that window are hit and the items of the
automaton state are named. Only stretches made of item vocabulary reach the automaton, which a vectorised lookup
of word fingerprints finds first; inside them words are compared as bytes, so nothing rests on fingerprints alone.

Defined cases: null or wordless texts have no words and no hits; items without id, text or words are ignored;
repeated items count once by id; repeated documents are judged one by one; an empty benchmark hits nothing.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk

#: Bytes of item text, about, in one pass over the documents; a larger benchmark takes several passes, one after the other,
#: so that neither the driver nor a worker ever holds more of it.
BLOCK_BYTES = 4 << 20
#: names that the operator gives itself; a column to keep that has one of them is left out
OWN = ("doc_id", "text", "n_words", "n_hit", "runs", "items", "rejected", "clean_text")
RUNS = pa.list_(pa.struct([("s", pa.int64()), ("e", pa.int64())]))
OUT = "doc_id long, n_words long, runs array<struct<s: long, e: long>>, items array<string>"


class SuffixAutomaton:
    """Of several sequences; state 0 is the root. owners holds, for each state, the sequences its strings occur in."""

    def __init__(self):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length, self.owners = [-1], [0], [set()]

    def _state(self, length: int, copy_of: int = -1) -> int:
        self.next.append(dict(self.next[copy_of]) if copy_of >= 0 else {})
        self.link.append(self.link[copy_of] if copy_of >= 0 else -1)
        self.owners.append(set(self.owners[copy_of]) if copy_of >= 0 else set())
        self.length.append(length)
        return len(self.length) - 1

    def _split(self, p: int, c: int) -> int:
        """The state that holds exactly the strings of p extended by c."""
        q = self.next[p][c]
        if self.length[q] == self.length[p] + 1:
            return q
        own = self._state(self.length[p] + 1, q)
        self.link[q] = own
        while p >= 0 and self.next[p].get(c) == q:
            self.next[p][c] = own
            p = self.link[p]
        return own

    def add(self, sequence: list[int], owner) -> None:
        last = 0
        for c in sequence:
            if c in self.next[last]:
                last = self._split(last, c)
            else:
                new, p = self._state(self.length[last] + 1), last
                while p >= 0 and c not in self.next[p]:
                    self.next[p][c] = new
                    p = self.link[p]
                self.link[new] = self._split(p, c) if p >= 0 else 0
                last = new
        at = 0
        for c in sequence:
            at = s = self.next[at][c]
            while s > 0 and owner not in self.owners[s]:
                self.owners[s].add(owner)
                s = self.link[s]

    def matches(self, sequence: list[int], least: int):
        """(end, owners) of each position where a string of least symbols that occurs in a sequence ends."""
        at = length = 0
        for i, c in enumerate(sequence):
            while at and c not in self.next[at]:
                at = self.link[at]
                length = self.length[at]
            if c in self.next[at]:
                at, length = self.next[at][c], length + 1
            if length >= least:
                while self.length[self.link[at]] >= least:
                    at = self.link[at]
                    length = self.length[at]
                yield i + 1, self.owners[at]


class Matcher:
    """The items, ready for matching: an automaton for full windows and a table of the whole short items."""

    def __init__(self, items: list[tuple[str, bytes]], window: int):
        self.window, self.vocabulary, self.short = window, {}, {}
        self.automaton = SuffixAutomaton()
        for item, text in items:
            buf = tk.LOWER[np.frombuffer(text, np.uint8)]
            words = tk.Words(buf, np.array([0, len(buf)]), tk.ALNUM_WORD)
            own = [words.text(i) for i in range(len(words))]
            if len(own) >= window:
                self.automaton.add([self.vocabulary.setdefault(w, len(self.vocabulary)) for w in own], item)
            elif own:
                self.short.setdefault(tuple(own), set()).add(item)
        self.known = np.sort(self._hashes(list(self.vocabulary)))
        self.lengths = {}
        for n in {len(x) for x in self.short}:
            keys = [b" ".join(x) for x in self.short if len(x) == n]
            self.lengths[n] = np.sort(np.concatenate([self._windows(k, n) for k in keys]))

    @staticmethod
    def _hashes(words: list[bytes]) -> np.ndarray:
        buf = np.frombuffer(b" ".join(words), np.uint8)
        return tk.Words(buf, np.array([0, len(buf)]), tk.ALNUM_WORD).hashes()

    def _windows(self, text: bytes, n: int) -> np.ndarray:
        h = self._hashes([text])
        return tk.word_rolling(h).of(np.arange(len(h) - n + 1), np.arange(n, len(h) + 1))

    def find(self, words: tk.Words):
        """(first word, one past the last, items) of each hit."""
        hashes, bounds = words.hashes(), words.row
        if len(self.known) and len(words):
            inside = self.known[np.minimum(np.searchsorted(self.known, hashes), len(self.known) - 1)] == hashes
            edge = np.flatnonzero(np.diff(np.concatenate(([False], inside, [False])).astype(np.int8)))
            for s, e in zip(edge[::2].tolist(), edge[1::2].tolist()):
                if e - s < self.window:
                    continue
                cuts = [s, *bounds[np.searchsorted(bounds, s, "right") : np.searchsorted(bounds, e)].tolist(), e]
                for a, b in zip(cuts, cuts[1:]):
                    if b - a >= self.window:
                        ids = [self.vocabulary.get(words.text(i), -1) for i in range(a, b)]
                        for end, owners in self.automaton.matches(ids, self.window):
                            yield a + end - self.window, a + end, owners
        if self.lengths and len(words):
            rolling, row = tk.word_rolling(hashes), words.row_of()
            for n, keys in self.lengths.items():
                at = np.arange(max(0, len(words) - n + 1))
                at = at[row[at] == row[at + n - 1]]
                fp = rolling.of(at, at + n)
                for i in at[keys[np.minimum(np.searchsorted(keys, fp), len(keys) - 1)] == fp].tolist():
                    if owners := self.short.get(tuple(words.text(j) for j in range(i, i + n))):
                        yield i, i + n, owners


_last: list = []


def _matcher(name: str, items, window: int) -> Matcher:
    """The block's matcher, built once in each worker and kept until the worker meets another block."""
    if not _last or _last[0] != (name, window):
        _last[:] = [(name, window), Matcher(items, window)]
    return _last[1]


def _blocks(items: DataFrame) -> tuple[int, Callable[[int], list[tuple[str, bytes]]]]:
    """How many blocks the items make, and what gives the items of one."""
    items = items.filter("item_id is not null and text is not null")
    n = max(1, -(-tk.total_bytes(items) // BLOCK_BYTES))
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(n))
    return n, lambda k: [(r[0], r[1].encode()) for r in items.filter(part == k).collect()]


def hits(docs: DataFrame, benchmark: DataFrame, window: int = 10, with_text: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_words, runs (hit words as disjoint [s, e) word ranges), items; with_text adds the text less the hit runs.
    keep: further columns of docs to carry along.

    One pass over the documents for each block of items. With several blocks the documents are staged once with a number
    for each row, by which what the passes find is put together; only then are documents shuffled.
    """
    tk.bounded_batches(docs.sparkSession)
    keep = tuple(c for c in keep if c not in OWN)
    docs = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"), *[docs[c].alias(f"_k{i}") for i, c in enumerate(keep)])
    kept = [f"_k{i}" for i in range(len(keep))]
    n_blocks, block = _blocks(tk.sequential_columns(benchmark, {"item_id": "string", "text": "string"}))
    cut_here = with_text and n_blocks == 1
    if n_blocks > 1:
        docs = tk.staged(docs.withColumn("_row", F.monotonically_increasing_id()))
    # with several blocks the documents are joined once more at the end, and bring id and further columns then
    kept_here = kept if n_blocks == 1 else []
    schema = OUT + (", clean_text string" if cut_here else "") + "".join(f", {c} {docs.schema[c].dataType.simpleString()}" for c in kept_here)

    def scan(items):
        name = uuid.uuid4().hex

        def run(batches):
            matcher = _matcher(name, items, window)
            for part in tk.slices(batches):
                buf, off = tk.flat(part.column(1))
                words = tk.Words(tk.LOWER[buf], off, tk.ALNUM_WORD)
                runs: dict[int, list] = {}
                names: dict[int, set] = {}
                for s, e, owners in matcher.find(words):
                    d = int(np.searchsorted(words.row, s, "right")) - 1
                    runs.setdefault(d, []).append((s - int(words.row[d]), e - int(words.row[d])))
                    names.setdefault(d, set()).update(owners)
                for d, own in runs.items():
                    runs[d] = _union(own)
                n = part.num_rows
                columns = [part.column(0), pa.array(np.diff(words.row), pa.int64()), pa.array([[{"s": s, "e": e} for s, e in runs.get(i, ())] for i in range(n)], RUNS), pa.array([sorted(names.get(i, ())) for i in range(n)], pa.list_(pa.string()))]
                if cut_here:
                    texts = part.column(1).to_pylist()
                    for d, own in runs.items():
                        raw, at, out = buf[off[d] : off[d + 1]].tobytes(), 0, []
                        for s, e in own:
                            i = int(words.row[d])
                            out.append(raw[at : words.start[i + s] - off[d]])
                            at = words.end[i + e - 1] - off[d]
                        texts[d] = b"".join([*out, raw[at:]]).decode()
                    columns.append(pa.array(texts, pa.string()))
                columns += [part.column(part.schema.get_field_index(c)) for c in kept_here]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "n_words", "runs", "items", *["clean_text"] * cut_here, *kept_here])

        return run

    if n_blocks == 1:
        return docs.mapInArrow(scan(block(0)), schema).withColumnsRenamed(dict(zip(kept, keep)))
    numbered = docs.select(F.col("_row").alias("doc_id"), "text")
    # each pass is written before the next block is fetched
    parts = [tk.staged(numbered.mapInArrow(scan(block(k)), schema).withColumnRenamed("doc_id", "_row")) for k in range(n_blocks)]
    every = reduce(DataFrame.unionByName, [x.filter(F.size("runs") > 0).drop("n_words") for x in parts])
    hit = every.groupBy("_row").agg(F.array_sort(F.flatten(F.collect_list("runs"))).alias("runs"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"))
    whole = docs.join(parts[0].select("_row", "n_words"), "_row").join(hit, "_row", "left")
    out = whole.select("doc_id", "n_words", "runs", "items", *(["text"] if with_text else []), *kept)

    def merge(batches):
        for batch in batches:
            runs = [_union([(r["s"], r["e"]) for r in rs or ()]) for rs in batch.column(2).to_pylist()]
            columns = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
            columns["runs"] = pa.array([[{"s": s, "e": e} for s, e in rs] for rs in runs], RUNS)
            columns["items"] = pc.if_else(pc.is_valid(batch.column(3)), batch.column(3), pa.array([[]] * batch.num_rows, pa.list_(pa.string())))
            if with_text:
                columns["text"] = pa.array([_cut_text(t, rs) for t, rs in zip(batch.column(4).to_pylist(), runs)], pa.string())
            yield pa.RecordBatch.from_arrays(list(columns.values()), list(columns))

    return out.mapInArrow(merge, out.schema).withColumnsRenamed({"text": "clean_text", **dict(zip(kept, keep))})


def _union(runs) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for s, e in sorted(runs):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [(s, e) for s, e in out]


def _cut_text(text, runs):
    """The text less the words of the runs."""
    if not text or not runs:
        return text
    raw = np.frombuffer(text.encode(), np.uint8)
    words, at, out = tk.Words(tk.LOWER[raw], np.array([0, len(raw)]), tk.ALNUM_WORD), 0, []
    for s, e in runs:
        out.append(raw[at : words.start[s]].tobytes())
        at = int(words.end[e - 1])
    return b"".join([*out, raw[at:].tobytes()]).decode()


def n_hit():
    return F.aggregate("runs", F.lit(0).cast("long"), lambda a, r: a + r["e"] - r["s"])


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = 10, max_coverage: float = 0.5, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text without its hit runs, n_hit, n_words, items, rejected (more than max_coverage of the words were hit), and keep."""
    found = hits(docs, benchmark, window, True, keep)
    return found.select("doc_id", F.col("clean_text").alias("text"), "n_words", n_hit().alias("n_hit"), "items", (n_hit() > max_coverage * F.col("n_words")).alias("rejected"), *[c for c in keep if c not in OWN])


def digest(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    found = hits(docs, benchmark)
    return found.select(
        "doc_id",
        "n_words",
        n_hit().alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"),
        (n_hit() > 0).alias("contaminated"),
    )
