"""Similarity join of documents on word shingles by Jaccard, with a partitioned universe.

Equal sets are one class from the start. The universe of shingle hashes is cut into m segments, where m depends on the
set's size band; a of them are also indexed by their one-deletion neighbourhoods. A set is indexed by its segments that
are not empty. Sets that reach the threshold differ in at most H elements, and each difference can spoil one segment, or
half of one with deletions; so a set that has more of these than H (its capacity; empty segments count nothing) shares a
signature with every partner (pigeonhole). Sets of less capacity are cut again by another hash, in round after round,
since one rich set of a pair is enough, and a set that stays poor is indexed by its single elements. The allocation of
(m, a) minimises a cost of rows, of further rounds and of expected false matches. A set that may link into the band below
is indexed there too. Groups that share a signature are named by their members, so that the many signatures of the same
sets make one group.

Links only matter up to connectivity, so no group emits all its pairs: first every member meets a leader of its group;
then, in rounds, each member of a group with several components meets its nearest one of another component by parity
sketches, whose distance never exceeds the true difference; what rounds leave open is compared whole, in bounded tiles,
between different components only. Every pair is verified exactly on the full sets.

Defined cases: null and wordless texts have the empty set and link with nothing; texts shorter than a shingle are one
shingle; of rows that repeat a doc_id with different words the one with the largest set stands for all; rows without
doc_id have no component; an empty table gives no rows.
"""

from __future__ import annotations

from math import erf, exp, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk
from schemahist.llm.components import components

#: Ratio of size bands; not below that of the sizes of sets that may link, so these lie in one band or two next to each other.
GROWTH = 1.6
BLOCK = 1024
#: Rows of one signature's group that are taken at once.
PIECE = 1 << 20
#: Least and most bits of a sketch; in between it has SPREAD bits for each element, rounded down to a power of two, or FINE
#: where only members that may link to another component are left.
SKETCH, SPREAD, FINE = (256, 1 << 17), 2, 16
#: What one expected false partner of a set costs (its sketch meets others, or its text), in signature rows, and the share of elements that other sets have too.
FALSE_WEIGHT, COMMON = 100.0, 0.25
#: Cuts of the universe that are tried for a set before it is indexed by its elements.
CUTS = 8
#: Rounds in which members meet their nearest one of another component only.
NEAREST_ROUNDS = 2


class Bands:
    """Size bands and, for each, how its universe is cut: (segments, of these with deletions)."""

    def __init__(self, num: int, den: int, most: int):
        self.num, self.den = num, den
        edges = [1]
        while edges[-1] <= most:
            edges.append(max(edges[-1] + 1, int(edges[-1] * GROWTH)))
        self.edges = np.array(edges)
        self.cuts = np.array([self.allocate(i) for i in range(len(edges) - 1)]).reshape(-1, 2)

    def difference(self, total):
        """Most elements in which two sets of so many elements together may differ."""
        return (self.den - self.num) * total // (self.den + self.num)

    def allocate(self, band: int) -> tuple[int, int]:
        top = int(self.edges[band + 1]) - 1
        h = int(self.difference(top + top * self.den // self.num))
        if h == 0:
            return 0, 0  # only equal sets link, and they are one class
        options = []
        for m in range(max(h // 2, 1), 2 * h + 8, max(1, h // 64)):
            size = top / m
            void, one = exp(-size), size * exp(-size)
            for a in sorted({0, *range(0, m + 1, max(1, m // 12)), m}):
                capacity = m * (1 - void) + a * (1 - void - one)
                spread = sqrt(m * void * (1 - void * (1 + size)) + a * one) + 1e-9
                poor = (1 - erf((capacity - h - 0.5) / spread / sqrt(2))) / 2
                if poor > 0.5:
                    continue
                rows = m * (1 - void) + a * (size - one)
                false = m * (exp(-size * (1 - COMMON)) - void) + a * size * (exp(-size * (1 - COMMON)) - void)
                options.append(((rows + FALSE_WEIGHT * false) / (1 - poor), m, a))
        return min(options)[1:]

    def of(self, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Each set's band, and whether it is indexed in the band below too."""
        band = np.searchsorted(self.edges, n, "right") - 1
        least = -(-n * self.num // self.den)
        return band, (band > 0) & (least < self.edges[np.maximum(band, 0)])

    def levels(self, n: np.ndarray):
        """The levels at which sets are indexed (-1: not) and the most differences of pairs that must meet there."""
        band, below = self.of(n)
        yield band, self.difference(n + n * self.den // self.num)
        yield np.where(below, band - 1, -1), self.difference(n + self.edges[np.maximum(band, 0)] - 1)


def shingle_sets(buf: np.ndarray, off: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each row, sorted, and the bounds of the rows."""
    words = tk.Words(tk.LOWER[buf], off, tk.PLAIN_WORD)
    rolling = tk.word_rolling(words.hashes())
    first, count = words.row[:-1], np.diff(words.row)
    own = np.where(count >= size, count - size + 1, np.minimum(count, 1))
    row = np.repeat(np.arange(len(own)), own)
    start = np.arange(own.sum()) - np.repeat(np.cumsum(own) - own, own) + first[row]
    value = rolling.of(start, np.minimum(start + size, words.row[row + 1]))
    order = np.lexsort((value, row))
    value, row = value[order], row[order]
    new = np.ones(len(value), bool)
    new[1:] = (value[1:] != value[:-1]) | (row[1:] != row[:-1])
    value, row = value[new], row[new]
    return value, np.searchsorted(row, np.arange(len(own) + 1))


def identities(values: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two independent order-free fingerprints of each set."""
    row = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    out = []
    for salt in (0x1234567, 0x89ABCDEF0123):
        total = np.zeros(len(bounds) - 1, np.uint64)
        np.add.at(total, row, tk.mix(values ^ np.uint64(salt)))
        out.append(tk.mix(total).view(np.int64))
    return out[0], out[1]


def sketches(values: np.ndarray, bounds: np.ndarray, spread: int = SPREAD) -> list[bytes]:
    """Parities of the counts of elements in cells, about spread times as many as the set is large (a power of two)."""
    n = np.diff(bounds)
    bits = np.clip(spread << np.floor(np.log2(np.maximum(n, 1))).astype(np.int64), *SKETCH)
    base = np.concatenate(([0], np.cumsum(bits)))
    row = np.repeat(np.arange(len(n)), n)
    count = np.bincount(base[row] + (values & (bits[row] - 1).astype(np.uint64)).astype(np.int64), minlength=base[-1])
    packed = np.packbits((count & 1).astype(np.uint8), bitorder="little")
    return [packed[a >> 3 : b >> 3].tobytes() for a, b in zip(base[:-1], base[1:])]


def signatures(values: np.ndarray, bounds: np.ndarray, bands: Bands) -> tuple[np.ndarray, np.ndarray]:
    """row and signature of each set, of its own band and where needed of the band below."""
    n = np.diff(bounds)
    row = np.repeat(np.arange(len(n)), n)
    mixed = tk.mix(values ^ np.uint64(0xC2B2AE3D27D4EB4F))
    rows, sigs = [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)]
    for level, limit in bands.levels(n):
        active = np.flatnonzero((n > 0) & (level >= 0) & (limit > 0))
        for k in range(CUTS + 1):
            if not len(active):
                break
            place = np.full(len(n), -1)
            place[active] = np.arange(len(active))
            used = place[row] >= 0
            r, v = place[row[used]], mixed[used]
            seed = tk.mix((level[active].astype(np.uint64) << np.uint64(32)) + np.uint64(k << 24))
            if k == CUTS:  # single elements
                rows.append(active[r])
                sigs.append(tk.mix(v + seed[r]))
                break
            m, a = bands.cuts[level[active]].T
            base = np.concatenate(([0], np.cumsum(m)))
            seg = ((tk.mix(values[used] ^ tk.mix(np.uint64([0x165667B19E3779F9 + k]))) >> np.uint64(32)) * m[r].astype(np.uint64) >> np.uint64(32)).astype(np.int64)
            at = base[r] + seg
            total, size = np.zeros(base[-1], np.uint64), np.bincount(at, minlength=base[-1])
            np.add.at(total, at, v)
            owner = np.repeat(np.arange(len(active)), m)
            number = np.arange(base[-1]) - base[owner]
            key = tk.mix(seed[owner] + number.astype(np.uint64))
            full = size > 0
            rows.append(active[owner[full]])
            sigs.append(tk.mix(total + key)[full])
            less = (seg < a[r]) & (size[at] > 1)
            rows.append(active[r[less]])
            sigs.append(tk.mix(total[at[less]] - v[less] + key[at[less]]))
            capacity = np.bincount(owner, full.astype(np.int64) + ((number < a[owner]) & (size > 1)), len(active))
            active = active[capacity <= limit[active]]
    return np.concatenate(rows), np.concatenate(sigs).view(np.int64)


def outlined(docs: DataFrame, size: int) -> DataFrame:
    """doc_id, n, f1, f2, h (hash of the text), sketch of every row."""

    def run(batches):
        for part in tk.slices(batches):
            values, bounds = shingle_sets(*tk.flat(part.column(1)), size)
            f1, f2 = identities(values, bounds)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(np.diff(bounds), pa.int64()), pa.array(f1), pa.array(f2), part.column(2), pa.array(sketches(values, bounds), pa.binary())], ["doc_id", "n", "f1", "f2", "h", "sketch"])

    return docs.withColumn("h", F.xxhash64("text")).mapInArrow(run, "doc_id long, n long, f1 long, f2 long, h long, sketch binary")


SIGNED, GROUPED = "sig long, cls long, n int", "gid long, cls long, n int, leader long"


def signed(size: int, bands: Bands):
    """sig, cls, n (its size): the signatures of every document, from batches of doc_id and text."""

    def run(batches):
        for part in tk.slices(batches):
            values, bounds = shingle_sets(*tk.flat(part.column(1)), size)
            row, sigs = signatures(values, bounds, bands)
            yield pa.RecordBatch.from_arrays([pa.array(sigs), part.column(0).take(pa.array(row)), pa.array(np.diff(bounds)[row].astype(np.int32))], ["sig", "cls", "n"])

    return run


def _sized(n1, n2, num: int, den: int):
    """Whether sets of these sizes can link."""
    return np.minimum(n1, n2) * den >= np.maximum(n1, n2) * num


def _shared(num: int, den: int):
    """gid, cls, n, leader: distinct members of signatures that several classes have. gid tells the set of members, or is
    the signature of a group that comes in pieces; the leader is the first member of the group, or the next, whose size
    fits (null for leaders themselves). The input is sorted by sig and cls."""

    def run(batches):
        cut = None  # signature, first member and its size of a group whose earlier pieces went on
        for table, starts in tk.grouped(batches, 1, limit=PIECE):
            sig, cls, n = (table.column(k).to_numpy() for k in (0, 1, 2))
            goes_on = cut is not None and cut[0] == sig[0]
            whole = not (len(starts) == 1 and len(sig) >= PIECE)
            new = np.ones(len(sig), bool)
            new[1:] = (sig[1:] != sig[:-1]) | (cls[1:] != cls[:-1])
            if not new.all():
                starts = np.searchsorted(np.flatnonzero(new), starts)
                sig, cls, n = sig[new], cls[new], n[new]
            ends = np.append(starts[1:], len(sig))
            size = ends - starts
            gid = tk.mix(np.add.reduceat(tk.mix(cls.view(np.uint64)), starts) + size.astype(np.uint64)).view(np.int64)
            alone = size > 1
            if goes_on or not whole:  # pieces keep the signature, and also a lone last row
                gid[0], alone[0] = sig[0], True
            first = np.zeros(len(gid), bool)
            first[np.unique(gid, return_index=True)[1]] = True
            alone &= first
            keep = np.repeat(alone, size)
            lead = np.full(len(sig), -1)
            # most groups are pairs
            two = starts[size == 2]
            lead[two[_sized(n[two], n[two + 1], num, den)] + 1] = 0
            lead[lead == 0] = np.flatnonzero(lead == 0) - 1
            several = alone & (size > 2)
            for a, b in zip(starts[several].tolist(), ends[several].tolist()):
                rest = np.arange(a, b)
                while len(rest) > 1:
                    one, rest = rest[0], rest[1:]
                    fit = _sized(n[one], n[rest], num, den)
                    lead[rest[fit]] = one
                    rest = rest[~fit]
            leader = np.where(lead >= 0, cls[lead], -1)
            has = lead >= 0
            if goes_on:
                own = np.arange(ends[0])
                fit = own[_sized(cut[2], n[own], num, den) & (cls[own] != cut[1])]
                leader[fit], has[fit] = cut[1], True
            if not whole and not goes_on:
                cut = (sig[0], cls[0], n[0])
            if keep.any():
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(gid, size)[keep]), pa.array(cls[keep]), pa.array(n[keep]), pa.array(leader[keep], mask=~has[keep])], ["gid", "cls", "n", "leader"])

    return run


def folded(sketch: bytes, size: int) -> np.ndarray:
    """A sketch folded to size bytes, as words of 64 bits; distances only shrink."""
    return np.bitwise_xor.reduce(np.frombuffer(sketch, np.uint64).reshape(-1, size // 8), axis=0)


def _crossing(num: int, den: int, nearest: bool):
    """member, leader, far: pairs of a tile in different components whose sizes and sketches allow a link; with nearest,
    for each member only its nearest one."""

    def run(batches):
        bands = Bands(num, den, 1)
        for table, starts in tk.grouped(batches, 3):
            sketch = table.column("sketch").to_pylist()
            width = np.array([len(x) for x in sketch])
            cls, n, comp, block, low, high = (table.column(c).to_numpy() for c in ("cls", "n", "comp", "block", "low", "high"))
            out = []
            for a, b in zip(starts.tolist(), [*starts[1:].tolist(), table.num_rows]):
                if (comp[a:b] == comp[a]).all():
                    continue
                place = np.zeros(b - a, np.int64)  # of a member in the stack of its width
                stacks = {}
                for w in np.unique(width[a:b]).tolist():
                    own = np.flatnonzero(width[a:b] == w)
                    place[own] = np.arange(len(own))
                    stacks[w] = np.frombuffer(b"".join([sketch[a + k] for k in own.tolist()]), np.uint64).reshape(len(own), -1)
                for i in range(a, b):
                    j = np.arange(a if nearest else i + 1, b)
                    j = j[(comp[j] != comp[i]) & ((block[j] != block[i]) | (low[a] == high[a])) & _sized(n[i], n[j], num, den)]
                    if not len(j):
                        continue
                    far = np.zeros(len(j), np.int64)
                    for w, stack in stacks.items():
                        at = np.flatnonzero(width[j] == w)
                        if not len(at):
                            continue
                        x, y = folded(sketch[i], min(w, len(sketch[i]))), stack[place[j[at] - a]]
                        if y.shape[1] > len(x):  # the larger sketch is folded to the smaller
                            y = np.bitwise_xor.reduce(y.reshape(len(at), -1, len(x)), axis=1)
                        far[at] = np.bitwise_count(x ^ y).sum(axis=1, dtype=np.int64)
                    fit = far <= bands.difference(n[i] + n[j])
                    j, far = j[fit], far[fit]
                    if len(j) and nearest:
                        best = np.lexsort((cls[j], far))[:1]
                        out.append((np.array([cls[i]]), cls[j[best]], far[best]))
                    elif len(j):
                        out.append((np.maximum(cls[i], cls[j]), np.minimum(cls[i], cls[j]), far))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x), pa.int64()) for x in zip(*out)], ["member", "leader", "far"])

    return run


def close(pairs: DataFrame, told: DataFrame, num: int, den: int) -> DataFrame:
    """member, leader, far of the pairs whose sketches allow a link; told: cls, n, sketch.

    The distance of two parity sketches never exceeds the number of elements in which the sets differ. The larger sketch is
    folded to the size of the smaller.
    """
    side = lambda name: told.select(F.col("cls").alias(name), F.col("n").alias(f"n_{name}"), F.col("sketch").alias(f"s_{name}"))
    rows = pairs.join(side("member"), "member").join(side("leader"), "leader").select("member", "leader", F.col("n_member").alias("n1"), F.col("n_leader").alias("n2"), F.col("s_member").alias("s1"), F.col("s_leader").alias("s2"))

    def run(batches):
        bands = Bands(num, den, 1)
        for batch in batches:
            m, lead, n1, n2 = (batch.column(k).to_numpy() for k in range(4))
            s1, s2 = batch.column(4).to_pylist(), batch.column(5).to_pylist()
            widths = np.array([(len(x), len(y)) for x, y in zip(s1, s2)]).reshape(-1, 2)
            far = np.zeros(len(m), np.int64)
            for a, b in np.unique(widths, axis=0).tolist():
                at = np.flatnonzero((widths[:, 0] == a) & (widths[:, 1] == b))
                x, y = (np.frombuffer(b"".join(s[i] for i in at), np.uint64).reshape(len(at), -1) for s in (s1, s2))
                while x.shape[1] != y.shape[1]:
                    half = max(x.shape[1], y.shape[1]) // 2
                    fold = lambda v: v[:, :half] ^ v[:, half:] if v.shape[1] > half else v  # noqa: E731, B023
                    x, y = fold(x), fold(y)
                far[at] = np.bitwise_count(x ^ y).sum(axis=1)
            ok = _sized(n1, n2, num, den) & (far <= bands.difference(n1 + n2))
            yield pa.RecordBatch.from_arrays([pa.array(m[ok]), pa.array(lead[ok]), pa.array(far[ok])], ["member", "leader", "far"])

    return rows.mapInArrow(run, "member long, leader long, far long")


def verified(pairs: DataFrame, info: DataFrame, texts: DataFrame, size: int, num: int, den: int) -> DataFrame:
    """The pairs (member, leader) that link, by their full sets; info: cls, h; texts: cls, h, text, repeats included.

    Each member's text goes to its leader; a leader with many members is copied to each of their blocks. Only texts that are
    likely to be asked for are shuffled.
    """
    crowd = pairs.groupBy("leader").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"))
    members = pairs.join(crowd, "leader").select("leader", F.pmod(F.xxhash64("member"), F.col("blocks")).cast("int").alias("block"), F.col("member").alias("cls"), F.lit(1).alias("role"))
    leaders = crowd.select("leader", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), F.col("leader").alias("cls"), F.lit(0).alias("role"))
    asked = members.unionByName(leaders).join(info.select("cls", "h"), "cls")
    some = tk.parted(texts, "cls", asked.select("cls").distinct())[1]
    rows = asked.join(some, ["cls", "h"]).select("leader", "block", "role", "cls", "text")
    rows = rows.repartition("leader", "block").sortWithinPartitions("leader", "block", "role", "cls")

    def run(batches):
        lead = key = None
        for part in tk.slices(batches):
            buf, off = tk.flat(part.column(4))
            values, bounds = shingle_sets(buf, off, size)
            found = []
            for i, (leader, block, role, cls) in enumerate(zip(*(part.column(k).to_pylist() for k in range(4)))):
                own = values[bounds[i] : bounds[i + 1]]
                if role == 0:
                    lead, key = own.copy(), (leader, block)
                elif key == (leader, block):
                    common = int((lead[np.minimum(np.searchsorted(lead, own), len(lead) - 1)] == own).sum()) if len(lead) else 0
                    if den * common >= num * (len(lead) + len(own) - common):
                        found.append((cls, leader))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*found)], ["member", "leader"])

    return rows.mapInArrow(run, "member long, leader long")


def sketched(rows: DataFrame, size: int) -> DataFrame:
    """cls and a fine sketch of each text; rows: cls, text."""

    def run(batches):
        for part in tk.slices(batches):
            values, bounds = shingle_sets(*tk.flat(part.column(1)), size)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sketches(values, bounds, FINE), pa.binary())], ["cls", "sketch"])

    return rows.select("cls", "text").mapInArrow(run, "cls long, sketch binary")


def nearest_of(pairs: DataFrame) -> DataFrame:
    """Each member with its nearest leader; pairs: member, leader, far."""
    return pairs.groupBy("member").agg(F.min_by("leader", F.struct("far", "leader")).alias("leader")).select("member", "leader")


def regrouped(met: DataFrame) -> DataFrame:
    """gid, cls, n of groups that have lost members: those that are left with the same ones become one group, and those left
    with a single one go. Where names of different groups meet by chance, their members meet too, and nothing is lost."""
    named = met.groupBy("gid").agg(F.bit_xor(F.xxhash64("cls")).alias("x"), F.count(F.lit(1)).alias("g")).filter("g > 1").select("gid", F.xxhash64("x", "g").alias("name"))
    return met.join(named, "gid").groupBy(F.col("name").alias("gid"), "cls").agg(F.min("n").alias("n"))


def open_tiles(met: DataFrame, comps: DataFrame, info: DataFrame) -> DataFrame:
    """gid, low, high, block, cls, n, comp, sketch: the members of groups that still hold several components, so that every
    two blocks of a group meet in one tile."""
    placed = met.select("gid", "cls", "n").join(comps.withColumnRenamed("a", "cls"), "cls", "left").withColumn("comp", F.coalesce("component", "cls")).drop("component")
    open_ = placed.groupBy("gid").agg(F.min("comp").alias("c1"), F.max("comp").alias("c2"), F.count(F.lit(1)).alias("g")).filter("c1 <> c2").select("gid", F.ceil(F.col("g") / BLOCK).cast("int").alias("blocks"))
    dealt = placed.join(open_, "gid").join(info.select("cls", "sketch"), "cls").withColumn("block", F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tiles = dealt.select("gid", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "block", "cls", "n", "comp", "sketch")
    return tiles.repartition("gid", "low", "high").sortWithinPartitions("gid", "low", "high", "cls")


def join(docs: DataFrame, size: int = 3, num: int = 90, den: int = 100) -> DataFrame:
    """doc_id, n_shingles, component_id of every row: components of links with den * common >= num * union."""
    docs = tk.sequential_columns(docs, {"doc_id": "long", "text": "string"})
    told = tk.staged(outlined(docs, size))
    bands = Bands(num, den, int(told.agg(F.coalesce(F.max("n"), F.lit(0))).first()[0]))
    sets = ["n", "f1", "f2"]
    named = told.filter("n > 0 and doc_id is not null")
    one = named.groupBy("doc_id").agg(F.max(F.struct(*sets, "h")).alias("p")).select("doc_id", "p.*")
    classes = tk.staged(one.groupBy(*sets).agg(F.min(F.struct("doc_id", "h")).alias("p")).select(*sets, F.col("p.doc_id").alias("cls"), "p.h"))
    # of equal sets one document is indexed; the others are told by a filter and, where it hits, by a join
    spare = tk.staged(named.select("doc_id", "h").distinct().join(classes.select(F.col("cls").alias("doc_id"), "h"), ["doc_id", "h"], "left_anti"))
    clear, likely = tk.parted(docs.filter("doc_id is not null"), "doc_id", spare.select("doc_id").distinct(), signed(size, bands), SIGNED)
    settled = likely.withColumn("h", F.xxhash64("text")).join(spare, ["doc_id", "h"], "left_anti").select("doc_id", "text")
    sig = clear.unionByName(settled.mapInArrow(signed(size, bands), SIGNED))
    shared = sig.repartition("sig").sortWithinPartitions("sig", "cls").mapInArrow(_shared(num, den), GROUPED)
    met = written = tk.staged(shared.dropDuplicates(["gid", "cls"]))
    some = classes.select("cls", "h").join(met.select("cls").distinct(), "cls", "left_semi")
    info = tk.staged(told.select(F.col("doc_id").alias("cls"), "n", "h", "sketch").join(some, ["cls", "h"], "left_semi").dropDuplicates(["cls"]))
    led = met.filter("leader is not null").select(F.col("cls").alias("member"), "leader").distinct()
    pairs = tk.staged(nearest_of(close(led, info, num, den)))
    texts = tk.staged(tk.parted(docs.select(F.col("doc_id").alias("cls"), "text", F.xxhash64("text").alias("h")), "cls", info.select("cls"))[1])
    tried, links, comps, last, sharp = pairs, None, None, False, info
    for round_ in range(NEAREST_ROUNDS + 2):
        found = tk.staged(verified(pairs, info, texts, size, num, den).distinct())
        fresh = not found.isEmpty()
        if links is None or fresh:
            links = found if links is None else links.unionByName(found)
            comps = components(links.select(F.col("member").alias("a"), F.col("leader").alias("b")))
        if last:
            break
        last = round_ == NEAREST_ROUNDS or (round_ > 0 and not fresh)
        across = open_tiles(met, comps, sharp).mapInArrow(_crossing(num, den, not last), "member long, leader long, far long")
        across = tk.staged(across.distinct() if last else nearest_of(across))
        if not last:  # who meets nobody of another component now never will
            alive = across.select(F.col("member").alias("cls"))
            met = tk.staged(regrouped(met.join(alive, "cls", "left_semi")))
            if not round_:
                sharp = tk.staged(sketched(tk.parted(texts, "cls", alive)[1].join(info.select("cls", "h"), ["cls", "h"]), size).dropDuplicates(["cls"]))
        pairs = tk.staged(across.select(F.greatest("member", "leader").alias("member"), F.least("member", "leader").alias("leader")).distinct().join(tried, ["member", "leader"], "left_anti"))
        tried = tried.unionByName(pairs)
    tk.discard(written, texts)  # all that follows reads written tables only
    whole = classes.join(comps.withColumnRenamed("a", "cls"), "cls", "left").select("n", "f1", "f2", F.coalesce("component", "cls").alias("component_id"))
    # written first, so that the join has plain sides and a set that very many documents share can be split
    out = told.select("doc_id", *sets).join(tk.staged(whole), sets, "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))


ORACLE = r"""
with w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
s as (select distinct doc_id, case when len(w) < 3 then array_to_string(w, ' ') else array_to_string(w[i:i + 2], ' ') end as s
      from w, unnest(range(1, greatest(2, len(w) - 1))) as u(i) where len(w) > 0),
n as (select doc_id, count(*) as n from s group by doc_id),
c as (select a.doc_id as x, b.doc_id as y, count(*) as k from s a join s b on a.s = b.s and a.doc_id < b.doc_id group by 1, 2),
l as (select x, y from c join n p on p.doc_id = x join n q on q.doc_id = y where 100 * k >= 90 * (p.n + q.n - k)),
e as (select x, y from l union all select y, x from l),
reach as (with recursive r(a, b) as (select doc_id, doc_id from documents union select r.a, e.y from r join e on e.x = r.b) select a, min(b) as m from r group by a)
select documents.doc_id, coalesce(n.n, 0)::bigint as n_shingles, reach.m as component_id
from documents left join n using (doc_id) join reach on reach.a = documents.doc_id
"""
