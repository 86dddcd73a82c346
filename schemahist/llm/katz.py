"""Language-model scores by Katz backoff with Good-Turing discounts.

The model is of order two over words and one end symbol. A pair seen in training keeps its discounted relative
frequency; the mass that the discounts free goes to unseen words in proportion to their unigram probability, divided by
the unigram mass of the words that are not seen after that context, so every context's probabilities sum to one
over the known words and one unknown word.

Nothing is kept row by row. Slices of documents are turned into packed blocks: the distinct pairs of a slice that
belong to one partition of the model, with the places where they occur. Partitions are by the first word; a word with
more than HOT_SHARE of all tokens (at most 1 / HOT_SHARE words) is spread over several. A partition merges its blocks,
asks the partitioned unigram table for the counts of its words, scores its pairs, and sends each slice one packed row of
sums per document. What depends on the discounts, which need the counts of counts of the whole corpus, stays open until
those are known: how often a document uses pairs of each low count, and the contexts of its unseen pairs. So does what depends on
all pairs of a spread word: whether it has a low count anywhere decides if half a count is set aside for it.

Defined cases: null and empty texts are the end symbol alone; words are told apart by 64-bit fingerprints; rows without
doc_id are scored and count as training rows; rows that repeat a doc_id are scored each; without any training token
every probability is that of the one unknown word, 1; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk

SLICE = 8 << 20
#: Bytes of text for each partition of the model and of the unigram table.
PART_BYTES, TABLE_BYTES = 14 << 20, 64 << 20
HOT_SHARE = 1e-4
#: Occurrences below which no word is spread.
HOT_FLOOR = 1000
LOW = 5
ADD = 0.1
START, END = np.uint64(0x1F83D9ABFB41BD6B), np.uint64(0x5BE0CD19137E2179)
BLOCK = "part int, slice long, block binary"


def dump(**arrays: np.ndarray) -> bytes:
    """Arrays as one binary value: name, type, length and bytes of each."""
    return b"".join(f"{k}:{np.asarray(v).dtype.str}:{len(v)};".encode() + np.ascontiguousarray(v).tobytes() for k, v in arrays.items())


def load(raw: bytes) -> dict[str, np.ndarray]:
    out, at = {}, 0
    while at < len(raw):
        to = raw.index(b";", at)
        name, kind, n = raw[at:to].decode().split(":")
        out[name] = np.frombuffer(raw, kind, int(n), to + 1)
        at = to + 1 + out[name].nbytes
    return out


def small(x: np.ndarray) -> np.ndarray:
    """The same whole numbers in the smallest unsigned type."""
    return x.astype(np.min_scalar_type(int(x.max()) if len(x) else 0))


def placed(h: np.ndarray, parts: int) -> np.ndarray:
    return ((tk.mix(h ^ np.uint64(0x3C6EF372FE94F82B)) >> np.uint64(33)) % np.uint64(parts)).astype(np.int64)


def tokens(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the tokens of each row, each row with its end, and the bounds of the rows; in bounded steps."""
    out, count, at = [], [], 0
    while at < len(off) - 1:
        to = max(at + 1, int(np.searchsorted(off, off[at] + tk.CHUNK, "right")) - 1)
        words = tk.Words(tk.LOWER[buf[off[at] : off[to]]], off[at : to + 1] - off[at], tk.PLAIN_WORD)
        out.append(np.insert(words.hashes(), words.row[1:], END))
        count.append(np.diff(words.row) + 1)
        at = to
    return (np.concatenate(out), np.concatenate(([0], np.cumsum(np.concatenate(count))))) if out else (np.zeros(0, np.uint64), np.zeros(1, np.int64))


def _unigrams(parts: int):
    """Training tokens of each slice, counted, by partition of the table."""

    def run(batches):
        for part in tk.slices(batches, limit=SLICE):
            h, bounds = tokens(*tk.flat(part.column(1)))
            train = part.column(2).to_numpy(zero_copy_only=False)
            keys, counts = np.unique(h[np.repeat(train, np.diff(bounds))], return_counts=True)
            own = placed(keys, parts)
            order = np.argsort(own, kind="stable")
            cut = np.searchsorted(own[order], np.arange(parts + 1))
            use = np.flatnonzero(np.diff(cut))
            blocks = [dump(keys=keys[order[a:b]], counts=small(counts[order[a:b]])) for a, b in zip(cut[use], cut[use + 1])]
            yield pa.RecordBatch.from_arrays([pa.array(use, pa.int32()), pa.array(np.zeros(len(use)), pa.int64()), pa.array(blocks, pa.binary())], ["part", "slice", "block"])

    return run


def _table(group: pa.Table) -> pa.Table:
    blocks = [load(b) for b in group.column("block").to_pylist()]
    keys, at = np.unique(np.concatenate([b["keys"] for b in blocks]), return_inverse=True)
    counts = np.bincount(at, weights=np.concatenate([b["counts"] for b in blocks])).astype(np.int64)
    return pa.table({"part": pa.array([group.column("part")[0].as_py()], pa.int32()), "n": pa.array([counts.sum()], pa.int64()), "v": pa.array([len(keys)], pa.int64()), "block": pa.array([dump(keys=keys, counts=counts)], pa.binary())})


def _frequent(least: float):
    def run(batches):
        for batch in batches:
            for raw in batch.column(0).to_pylist():
                b = load(raw)
                pick = b["counts"] >= least
                yield pa.RecordBatch.from_arrays([pa.array(b["keys"][pick].view(np.int64)), pa.array(b["counts"][pick])], ["h", "c"])

    return run


def _pairs(parts: int, hot: np.ndarray, spread: np.ndarray):
    """Packed blocks of each slice, and one row of its documents for part -1 - (slice mod parts)."""

    def run(batches):
        from pyspark import TaskContext

        slice_id = TaskContext.get().partitionId() << 32
        for part in tk.slices(batches, limit=SLICE):
            slice_id += 1
            h2, bounds = tokens(*tk.flat(part.column(1)))
            n_docs = part.num_rows
            uniq, b = np.unique(np.append(h2, START), return_inverse=True)
            start_id = b[-1]
            b = b[:-1]
            a = np.empty_like(b)
            a[1:] = b[:-1]
            a[bounds[:-1]] = start_id
            doc = np.repeat(np.arange(n_docs), np.diff(bounds))
            u, d = len(uniq), max(n_docs, 1)
            packed = (a * u + b) * d + doc  # below 2**63: u * u * d stays far smaller for a slice of this size
            packed.sort()
            key = packed // d
            posting = small(packed - key * d)
            new = np.ones(len(key), bool)
            new[1:] = key[1:] != key[:-1]
            first = np.flatnonzero(new)
            occurs = np.diff(np.append(first, len(key)))
            key = key[first]
            a, b = key // u, key % u
            where = placed(uniq, parts)
            own = where[a]
            if len(hot):
                place = np.minimum(np.searchsorted(hot, uniq), len(hot) - 1)
                ways = np.where(hot[place] == uniq, spread[place], 1)
                own = (own + np.where(ways[a] > 1, where[b] % ways[a], 0)) % parts
            order = np.argsort(own, kind="stable")
            cut = np.searchsorted(own[order], np.arange(parts + 1))
            train = part.column(2).to_numpy(zero_copy_only=False)
            use, blocks = np.flatnonzero(np.diff(cut)), []
            for q in use:
                k = order[cut[q] : cut[q + 1]]
                context, at = np.unique(a[k], return_counts=True)
                second, local = np.unique(b[k], return_inverse=True)
                n = occurs[k]
                places = np.repeat(first[k] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                blocks.append(dump(context=uniq[context], size=small(at), word=uniq[second], second=small(local), occurs=np.minimum(n, 255).astype(np.uint8), often=n[n >= 255].astype(np.int64), doc=posting[places], train=np.packbits(train), docs=np.array([n_docs])))
            yield pa.RecordBatch.from_arrays([pa.array(use, pa.int32()), pa.array(np.full(len(use), slice_id), pa.int64()), pa.array(blocks, pa.binary())], ["part", "slice", "block"])
            ids = part.column(0)
            known = np.array(ids.is_valid())
            docs = dump(doc_id=np.array(ids.fill_null(0)), known=known.astype(np.uint8), held=part.column(3).to_numpy(zero_copy_only=False).astype(np.uint8), tokens=np.diff(bounds))
            yield pa.RecordBatch.from_arrays([pa.array([-1 - slice_id % parts], pa.int32()), pa.array([slice_id], pa.int64()), pa.array([docs], pa.binary())], ["part", "slice", "block"])

    return run


def _words(blocks: list[dict]) -> np.ndarray:
    """All words of a partition, and the end; in one order wherever it is computed."""
    return np.unique(np.concatenate([*(b["context"] for b in blocks), *(b["word"] for b in blocks), np.array([END])]))


def _asked(tables: int):
    def run(group: pa.Table) -> pa.Table:
        q = group.column("part")[0].as_py()
        out = []
        if q >= 0:
            words = _words([load(b) for b in group.column("block").to_pylist()])
            own = placed(words, tables)
            out = [(t, q, dump(keys=words[own == t])) for t in np.unique(own).tolist()]
        t, back, keys = zip(*out) if out else ((), (), ())
        return pa.table({"part": pa.array(t, pa.int32()), "back": pa.array(back, pa.int32()), "block": pa.array(keys, pa.binary())})

    return run


def _answered(asked: pa.Table, table: pa.Table) -> pa.Table:
    own = load(table.column("block")[0].as_py()) if table.num_rows else {"keys": np.zeros(0, np.uint64), "counts": np.zeros(0, np.int64)}
    counts = []
    for raw in asked.column("block").to_pylist():
        keys = load(raw)["keys"]
        at = np.minimum(np.searchsorted(own["keys"], keys), max(len(own["keys"]) - 1, 0))
        counts.append(dump(counts=small(np.where(own["keys"][at] == keys, own["counts"][at], 0) if len(own["keys"]) else np.zeros(len(keys), np.int64))))
    return pa.table({"part": asked.column("back"), "table": asked.column("part"), "block": pa.array(counts, pa.binary())})


OUT = "slice long, kind int, block binary"


def _rows(rows: list[tuple]) -> pa.Table:
    s, k, b = zip(*rows) if rows else ((), (), ())
    return pa.table({"slice": pa.array(s, pa.int64()), "kind": pa.array(k, pa.int32()), "block": pa.array(b, pa.binary())})


def _scored(tables: int, total: int, distinct: int, hot: np.ndarray):
    """Of one partition: kind 0, sums per document of a slice; 1, counts of counts; 2, its part of hot contexts; 3, documents."""
    z = total + ADD * (distinct + 1)

    def run(blocks: pa.Table, answers: pa.Table) -> pa.Table:
        if not blocks.num_rows:
            return _rows([])
        if blocks.column("part")[0].as_py() < 0:
            return _rows([(s, 3, b) for s, b in zip(blocks.column("slice").to_pylist(), blocks.column("block").to_pylist())])
        slices = blocks.column("slice").to_pylist()
        parts = [load(b) for b in blocks.column("block").to_pylist()]
        words = _words(parts)
        own = placed(words, tables)
        count = np.zeros(len(words), np.int64)
        for t, raw in zip(answers.column("table").to_pylist(), answers.column("block").to_pylist()):
            count[own == t] = load(raw)["counts"]
        w = len(words)
        keys, trained, owners, docs, base = [], [], [], [], []
        shift = 0
        for p in parts:
            n = p["occurs"].astype(np.int64)
            n[n == 255] = p["often"]
            context = np.repeat(np.searchsorted(words, p["context"]), p["size"].astype(np.int64))
            keys.append(context * w + np.searchsorted(words, p["word"])[p["second"]])
            train = np.unpackbits(p["train"], count=int(p["docs"][0]))
            trained.append(np.add.reduceat(train[p["doc"]].astype(np.int64), np.cumsum(n) - n))
            owners.append(n)
            docs.append(p["doc"].astype(np.int32) + np.int32(shift))
            base.append(shift)
            shift += int(p["docs"][0])
        key, at = np.unique(np.concatenate(keys), return_inverse=True)
        r = np.bincount(at, weights=np.concatenate(trained)).astype(np.int64)
        of_token = np.repeat(at.astype(np.int32), np.concatenate(owners))
        doc = np.concatenate(docs)
        del keys, trained, owners, docs, at
        context, second = key // w, key % w
        # the start is no token: it precedes one token of each training document, as often as the end occurs
        size = np.where(words == START, count[np.searchsorted(words, END)], count)
        seen = r > 0
        used, c = np.unique(context, return_inverse=True)
        low = np.stack([np.bincount(c[r == k], minlength=len(used)) for k in range(1, LOW + 1)], axis=1)
        mass = np.bincount(c[seen], weights=count[second[seen]] + ADD, minlength=len(used))
        is_hot = np.isin(words[used], hot)
        # a context whose pairs are all frequent frees no mass by discounts: half a count is set aside
        frequent = (low.sum(axis=1) == 0) & (size[used] > 0)
        dry = ~is_hot & frequent
        n1 = size[used][c].astype(np.float64)
        with np.errstate(divide="ignore", invalid="ignore"):
            value = np.where(seen, np.log10(r / n1) + np.where(dry[c], np.log10(n1 / (n1 + 0.5)), 0), np.log10((count[second] + ADD) / z))
        sums = np.bincount(doc, weights=value[of_token], minlength=shift)
        plain = np.bincount(doc, weights=np.log10(count[second] + ADD)[of_token], minlength=shift)
        known = np.bincount(doc[(count[second] > 0)[of_token]], minlength=shift)
        # one count for unseen, each low and all higher numbers of occurrences
        kinds = LOW + 2
        tally = np.bincount(doc * kinds + np.minimum(r, LOW + 1).astype(np.int8)[of_token], minlength=shift * kinds).reshape(-1, kinds)
        lows, touched = tally[:, 1 : LOW + 1], tally.any(axis=1)
        open_token = (~seen & (n1 > 0))[of_token]
        open_doc, open_context = doc[open_token], c[of_token[open_token]]
        # of a hot context other partitions may hold low counts: its seen pairs here wait until all are added up
        wait = (seen & (is_hot & frequent)[c])[of_token]
        wait_key, wait_n = np.unique(doc[wait].astype(np.int64) * len(used) + c[of_token[wait]], return_counts=True)
        wait_doc, wait_context = wait_key // max(len(used), 1), wait_key % max(len(used), 1)
        out = []
        for s, b, p in zip(slices, base, parts):
            e = b + int(p["docs"][0])
            d = b + np.flatnonzero(touched[b:e])
            mine = (open_doc >= b) & (open_doc < e)
            which, ref = np.unique(open_context[mine], return_inverse=True)
            k = slice(*np.searchsorted(wait_doc, (b, e)))
            waits, wait_ref = np.unique(wait_context[k], return_inverse=True)
            # a partial sum in single precision: a relative error below 1e-7
            out.append((s, 0, dump(doc=small(d - b), sums=sums[d].astype(np.float32), plain=plain[d], known=small(known[d]), lows=small(lows[d].ravel()), open=small(open_doc[mine] - b), ref=small(ref), size=size[used[which]], low=small(low[which].ravel()), mass=mass[which], dry=dry[which].astype(np.uint8), hot=np.where(is_hot[which], words[used[which]], np.uint64(0)), wait_doc=small(wait_doc[k] - b), wait_ref=small(wait_ref), wait_n=small(wait_n[k]), wait_hot=words[used[waits]], wait_size=small(size[used[waits]]))))
        out.append((-1, 1, dump(counts=np.bincount(np.minimum(r, LOW + 2), minlength=LOW + 3)[1 : LOW + 2])))
        if is_hot.any():
            out.append((-1, 2, dump(hot=words[used[is_hot]], low=low[is_hot].ravel(), mass=mass[is_hot])))
        return _rows(out)

    return run


def _by_slice(group: pa.Table) -> pa.Table:
    """All rows of a slice folded into one; rows of no slice pass."""
    s = group.column("slice")[0].as_py()
    if s < 0:
        return group
    kinds, blocks = group.column("kind").to_pylist(), [load(b) for b in group.column("block").to_pylist()]
    docs = next(b for k, b in zip(kinds, blocks) if k == 3)
    n = len(docs["tokens"])
    sums, plain, known, lows = np.zeros(n), np.zeros(n), np.zeros(n, np.int64), np.zeros((n, LOW), np.int64)
    parts = [b for k, b in zip(kinds, blocks) if k == 0]
    shift, refs = 0, []
    wait_shift, wait_refs = 0, []
    for b in parts:
        d = b["doc"].astype(np.int64)
        sums[d] += b["sums"]
        plain[d] += b["plain"]
        known[d] += b["known"]
        lows[d] += b["lows"].reshape(-1, LOW)
        refs.append(b["ref"].astype(np.int64) + shift)
        shift += len(b["size"])
        wait_refs.append(b["wait_ref"].astype(np.int64) + wait_shift)
        wait_shift += len(b["wait_hot"])
    joined = lambda xs: small(np.concatenate(xs) if xs else np.zeros(0, np.int64))
    cat = lambda name: np.concatenate([b[name] for b in parts]) if parts else np.zeros(0, np.int64)
    own = dump(**docs, sums=sums, plain=plain, known_tokens=known, lows=small(lows.ravel()), open=small(cat("open")), ref=joined(refs), size=small(cat("size")), low=small(cat("low")), mass=cat("mass"), dry=cat("dry"), hot=cat("hot"), wait_doc=small(cat("wait_doc")), wait_ref=joined(wait_refs), wait_n=small(cat("wait_n")), wait_hot=cat("wait_hot"), wait_size=small(cat("wait_size")))
    return _rows([(s, 3, own)])


def discounts(counts: np.ndarray) -> np.ndarray:
    """Good-Turing ratios for counts 1..LOW from the numbers of pairs with counts 1..LOW+1; half a count where these fail."""
    n = np.concatenate(([0.0], counts.astype(np.float64)))
    out = np.zeros(LOW)
    a = (LOW + 1) * n[LOW + 1] / n[1] if n[1] else 1.0
    for r in range(1, LOW + 1):
        d = ((r + 1) * n[r + 1] / (r * n[r]) - a) / (1 - a) if n[r] and a < 1 else 0
        out[r - 1] = d if 0 < d < 1 else (r - 0.5) / r
    return out


def free_share(size, low, mass, dry, d: np.ndarray, z: float) -> np.ndarray:
    """Backoff weight of contexts: the mass their discounts free over the unigram mass of their unseen words."""
    size = np.maximum(size.astype(np.float64), 1)
    free = np.where(dry > 0, 0.5 / (size + 0.5), (low * ((1 - d) * np.arange(1, LOW + 1))[None, :]).sum(axis=1) / size)
    return free / (1 - mass / z)


def _finished(total: int, distinct: int, d: np.ndarray, hot: np.ndarray, hot_low: np.ndarray, hot_mass: np.ndarray):
    z = total + ADD * (distinct + 1)

    def run(batches):
        for batch in batches:
            for raw in batch.column(0).to_pylist():
                b = load(raw)
                n = len(b["tokens"])
                low, mass = b["low"].reshape(-1, LOW).astype(np.float64), b["mass"].copy()
                dry = b["dry"].copy()
                at = np.flatnonzero(b["hot"] > 0)
                if len(at):
                    k = np.searchsorted(hot, b["hot"][at])
                    low[at], mass[at] = hot_low[k], hot_mass[k]
                    dry[at] = hot_low[k].sum(axis=1) == 0
                weight = np.log10(free_share(b["size"], low, mass, dry, d, z)) if len(low) else np.zeros(0)
                score = b["sums"] + b["lows"].reshape(-1, LOW) @ np.log10(d)
                score += np.bincount(b["open"].astype(np.int64), weights=weight[b["ref"].astype(np.int64)], minlength=n) if len(b["open"]) else 0
                if len(b["wait_hot"]):
                    of = b["wait_size"].astype(np.float64)
                    aside = np.where(hot_low[np.searchsorted(hot, b["wait_hot"])].sum(axis=1) == 0, np.log10(of / (of + 0.5)), 0)
                    score += np.bincount(b["wait_doc"].astype(np.int64), weights=b["wait_n"] * aside[b["wait_ref"].astype(np.int64)], minlength=n)
                plain = b["plain"] - b["tokens"] * np.log10(z)
                ids = pa.array(b["doc_id"], pa.int64(), mask=b["known"] == 0)
                yield pa.RecordBatch.from_arrays([ids, pa.array(b["held"] > 0), pa.array(b["tokens"], pa.int64()), pa.array(b["known_tokens"], pa.int64()), pa.array(np.full(n, total), pa.int64()), pa.array(plain), pa.array(score)], ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return run


def score(docs: DataFrame, folds: int = 10, fold: int = 0) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row; trained outside the fold."""
    docs = tk.sequential_columns(docs, {"doc_id": "long", "text": "string"})
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % folds == fold, F.lit(False))
    docs = docs.select("doc_id", "text", (~held).alias("train"), held.alias("held"))
    size = tk.total_bytes(docs)
    parts, tables = max(1, -(-size // PART_BYTES)), max(1, -(-size // TABLE_BYTES))
    counted = docs.mapInArrow(_unigrams(tables), BLOCK).groupBy("part").applyInArrow(_table, "part int, n long, v long, block binary")
    table = tk.staged(counted)
    total, distinct = (int(x) for x in table.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("v"), F.lit(0))).first())
    # at most 1 / HOT_SHARE words have that share of all tokens
    frequent = sorted((int(r[0]) % (1 << 64), int(r[1])) for r in table.select("block").mapInArrow(_frequent(max(HOT_SHARE * total, HOT_FLOOR)), "h long, c long").collect())
    # the end precedes nothing; the start precedes as many tokens as there are ends
    frequent = sorted((int(START) if h == int(END) else h, c) for h, c in frequent)
    hot = np.array([h for h, _ in frequent], np.uint64)
    spread = np.array([min(parts, 1 + int(c * parts // max(total, 1) * 4)) for _, c in frequent], np.int64)

    blocks = docs.mapInArrow(_pairs(parts, hot, spread), BLOCK)
    asked = blocks.groupBy("part").applyInArrow(_asked(tables), "part int, back int, block binary")
    answers = asked.groupBy("part").cogroup(table.select("part", "block").groupBy("part")).applyInArrow(_answered, "part int, table int, block binary")
    scored = blocks.groupBy("part").cogroup(answers.groupBy("part")).applyInArrow(_scored(tables, total, distinct, hot), OUT)
    spread_out = scored.withColumn("group", F.when(F.col("slice") < 0, -1 - F.pmod(F.xxhash64("block"), F.lit(64))).otherwise(F.col("slice")))
    folded = tk.staged(spread_out.groupBy("group").applyInArrow(lambda t: _by_slice(t.select(["slice", "kind", "block"])), OUT))

    def add_counts(batches):
        found = [load(x)["counts"] for b in batches for x in b.column(0).to_pylist()]
        yield pa.RecordBatch.from_arrays([pa.array([np.sum(found, axis=0).astype(np.int64) if found else np.zeros(LOW + 1, np.int64)], pa.list_(pa.int64()))], ["n"])

    def spread_hot(batches):
        for b in batches:
            for raw in b.column(0).to_pylist():
                x = load(raw)
                yield pa.RecordBatch.from_arrays([pa.array(x["hot"].view(np.int64)), pa.array(list(x["low"].reshape(-1, LOW).astype(np.int64)), pa.list_(pa.int64())), pa.array(x["mass"])], ["h", "low", "mass"])

    numbers = folded.filter("kind = 1").select("block").mapInArrow(add_counts, "n array<long>").agg(*[F.coalesce(F.sum(F.col("n")[k]), F.lit(0)) for k in range(LOW + 1)]).first()
    d = discounts(np.array([int(x) for x in numbers]))
    shared = folded.filter("kind = 2").select("block").mapInArrow(spread_hot, "h long, low array<long>, mass double").groupBy("h").agg(*[F.sum(F.col("low")[k]) for k in range(LOW)], F.sum("mass")).collect()  # as many rows as hot words
    rows = sorted((int(r[0]) % (1 << 64), [float(x) for x in r[1 : LOW + 1]], float(r[LOW + 1])) for r in shared)
    hot_low = np.array([x[1] for x in rows]).reshape(-1, LOW)
    finish = _finished(total, distinct, d, np.array([x[0] for x in rows], np.uint64), hot_low, np.array([x[2] for x in rows]))
    return folded.filter("kind = 3").select("block").mapInArrow(finish, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
