"""Toxicity scores from a small convolutional network over hashed word embeddings, trained in numpy.

Words are hashed into a fixed number of buckets, each with an embedding; a word's beginnings of a few bytes have buckets
of their own, so that inflected and compound forms not seen in training share what is known of their stem, and a word's
embedding is the sum of its buckets'. Filters of several widths slide over the words of the whole text, are rectified and
max-pooled, and a logistic layer gives the score. One embedding channel starts at the shrunken log-odds of its bucket
among the training rows. Because embedding and filters are linear, they are folded into one table of filter responses per
bucket before scoring, so scoring is a lookup for each distinct word of a slice, a shifted sum and a maximum.

Training takes at most MAX_TRAIN labelled rows (a documented bound, chosen by a hash of doc_id), in one task; only the
weights pass through the driver. Scoring covers all rows.
Thresholds by language come from all labelled rows of a fold that is not trained on.
Defined cases: null, empty and wordless texts get the score of all-zero pools; rows without label never train; when
no row or only one class can be learnt from, the score is the smoothed share of label 1. Ties do not matter.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk

MAX_TRAIN = 8000
BUCKETS, DIM, FILTERS, WIDTHS = 1 << 16, 8, 8, (1, 2, 3)
#: First bucket, number of buckets (a power of two) and bytes of each part of a word (0: the whole); shorter words lack a part.
PARTS = ((1, 1 << 15, 0), (1 + (1 << 15), 1 << 14, 4), (1 + (1 << 15) + (1 << 14), 1 << 13, 6))
#: Rows in which a bucket must occur for its log-odds to count half.
SHRINK = 4
SLICE = 512 << 10
THRESHOLD = 0.3


class ConvText:
    """Weights, training and scoring of the network."""

    def __init__(self, seed: int = 7):
        r = np.random.default_rng(seed)
        self.emb = r.normal(0, 0.1, (BUCKETS, DIM)).astype(np.float32)
        self.kernels = [r.normal(0, 0.3, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
        self.bias = [np.full(FILTERS, 0.0, np.float32) for _ in WIDTHS]
        self.out = np.zeros(FILTERS * len(WIDTHS), np.float32)
        self.shift, self.constant, self._folded = np.float32(0), None, None

    @staticmethod
    def buckets(words: tk.Words) -> np.ndarray:
        """The buckets of each word's parts, one row for each word; 0 stands for a part that is missing."""
        rolling, out = tk.byte_rolling(words.buf), np.zeros((len(words), len(PARTS)), np.uint16)
        for k, (base, number, size) in enumerate(PARTS):
            has = np.arange(len(words)) if not size else np.flatnonzero(words.end - words.start > size)
            name = rolling.of(words.start[has], words.end[has] if not size else words.start[has] + size)
            out[has, k] = base + (name & np.uint64(number - 1)).astype(np.int64)
        return out

    @staticmethod
    def types(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Distinct rows of buckets, and which of them each word is."""
        key = ids[:, 0].astype(np.uint64)
        for k in range(1, ids.shape[1]):
            key = key << np.uint64(16) | ids[:, k].astype(np.uint64)
        _, first, which = np.unique(key, return_index=True, return_inverse=True)
        return ids[first].astype(np.int64), which

    def table(self) -> np.ndarray:
        """Responses of every filter part to every bucket, side by side."""
        return np.concatenate([self.emb @ k[j] for k in self.kernels for j in range(k.shape[0])], axis=1)

    def folded(self) -> np.ndarray:
        """The table, made once for each process that scores."""
        if self._folded is None:
            self._folded = self.table()
        return self._folded

    def pools(self, table: np.ndarray, ids: np.ndarray, bounds: np.ndarray, where: bool = False):
        """Rectified maxima of each row's filters; with where, also the word at which each maximum starts (-1: none).

        table: responses of each kind of word; ids: the kind of each word.
        """
        n = len(bounds) - 1
        pooled = np.zeros((n, self.out.size), np.float32)
        at = np.full((n, self.out.size), -1, np.int64)
        if not len(ids):
            return pooled, at
        full = np.flatnonzero(np.diff(bounds) > 0)
        last = np.repeat(bounds[1:], np.diff(bounds))
        col = 0
        for w, b, f in zip(WIDTHS, self.bias, range(len(WIDTHS))):
            conv = np.zeros((len(ids), FILTERS), np.float32) + b
            for j in range(w):
                part = table[ids[j:], col : col + FILTERS]
                if j:
                    part *= (np.arange(j, len(ids)) < last[: len(ids) - j])[:, None]
                conv[: len(ids) - j] += part
                col += FILTERS
            own = slice(f * FILTERS, (f + 1) * FILTERS)
            pooled[full, own] = np.maximum.reduceat(conv, bounds[full], axis=0)
            if where:
                for d in full.tolist():
                    at[d, own] = bounds[d] + conv[bounds[d] : bounds[d + 1]].argmax(axis=0)
        at[pooled <= 0] = -1
        return np.maximum(pooled, 0), at

    def score(self, ids: np.ndarray, bounds: np.ndarray, table: np.ndarray | None = None) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(bounds) - 1, self.constant)
        table = self.table() if table is None else table
        own, which = self.types(ids)
        pooled, _ = self.pools(table[own].sum(axis=1, dtype=np.float32), which, bounds)
        return 1 / (1 + np.exp(-(pooled @ self.out + self.shift).astype(np.float64).clip(-30, 30)))

    def train(self, ids: np.ndarray, bounds: np.ndarray, label: np.ndarray, epochs: int = 6, batch: int = 64, rate: float = 0.02, seed: int = 7) -> ConvText:
        n, share = len(label), (label.sum() + 0.5) / (len(label) + 1)
        if n == 0 or label.min() == label.max():
            self.constant = float(share)
            return self
        self._initialise(ids, bounds, label)
        self.shift = np.float32(np.log(share / (1 - share)))
        state: dict[str, list] = {}
        r = np.random.default_rng(seed)
        step = 0

        def adam(name, value, grad, lr=rate):
            m, v = state.setdefault(name, [np.zeros_like(value), np.zeros_like(value)])
            m += 0.1 * (grad - m)
            v += 0.01 * (grad * grad - v)
            return value - lr * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-6)

        for epoch in range(max(epochs, min(60, 2000 * batch // max(n, 1) // 8))):
            order = r.permutation(n)
            for k in range(0, n, batch):
                rows = order[k : k + batch]
                step += 1
                size = bounds[rows + 1] - bounds[rows]
                own = np.concatenate([[0], np.cumsum(size)])
                words = np.concatenate([ids[bounds[d] : bounds[d + 1]] for d in rows])
                used, local = self.types(words)
                known = self.emb[used].sum(axis=1)
                parts = np.concatenate([known @ kk[j] for kk in self.kernels for j in range(kk.shape[0])], axis=1)
                pooled, at = self.pools(parts, local, own, where=True)
                p = 1 / (1 + np.exp(-(pooled @ self.out + self.shift)))
                err = ((p - label[rows]) / len(rows)).astype(np.float32)
                g_pool = err[:, None] * self.out[None, :]
                g_emb = np.zeros((len(used), DIM), np.float32)
                last = np.repeat(own[1:], size)
                for f, w in enumerate(WIDTHS):
                    g_k, g_b = np.zeros_like(self.kernels[f]), np.zeros_like(self.bias[f])
                    for c in range(FILTERS):
                        col = f * FILTERS + c
                        hit = np.flatnonzero(at[:, col] >= 0)
                        g, pos = g_pool[hit, col], at[hit, col]
                        g_b[c] = g.sum()
                        for j in range(w):
                            fits = pos + j < last[pos]
                            word = local[pos[fits] + j]
                            g_k[j, :, c] += g[fits] @ known[word]
                            np.add.at(g_emb, word, g[fits, None] * self.kernels[f][j, :, c][None, :])
                    self.kernels[f] = adam(f"k{f}", self.kernels[f], g_k + 1e-4 * self.kernels[f])
                    self.bias[f] = adam(f"b{f}", self.bias[f], g_b)
                self.out = adam("out", self.out, pooled.T @ err + 1e-4 * self.out)
                self.shift = adam("shift", self.shift, np.float32(err.sum()))
                np.subtract.at(self.emb, used, rate * 5 * g_emb[:, None, :] * (used > 0)[:, :, None])
        return self

    def _initialise(self, ids: np.ndarray, bounds: np.ndarray, label: np.ndarray) -> None:
        """Channel 0 from the shrunken log-odds of buckets; one filter of each width starts by reading it."""
        bad, all_ = np.zeros(BUCKETS), np.zeros(BUCKETS)
        for i, hit in enumerate(label):
            own = np.unique(ids[bounds[i] : bounds[i + 1]])
            all_[own] += 1
            bad[own] += hit
        share = label.mean()
        odds = np.log((bad + share) / (all_ - bad + 1 - share) * (1 - share) / share) * all_ / (all_ + SHRINK)
        self.emb[:, 0] = np.maximum(odds, 0)
        self.emb[0] = 0
        for k, b in zip(self.kernels, self.bias):
            k[:, :, 0] = 0
            k[:, 0, 0] = 1 / k.shape[0]
            b[0] = -0.5
        self.out[::FILTERS] = 0.5


def training_rows(docs: DataFrame, labels: DataFrame, held_out, most: int = MAX_TRAIN) -> DataFrame:
    """text and label of at most most labelled rows outside the held-out fold, in a fixed order."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).filter("doc_id is not null and toxic is not null")
    known = known.filter(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)  # at most MAX_TRAIN small rows: safe to broadcast
    return docs.join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "toxic")


def in_fold(doc_id, folds: int = 4, fold: int = 2):
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds == fold, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, held_out=in_fold, most: int = MAX_TRAIN) -> ConvText:
    docs = tk.sequential_columns(docs, {"doc_id": "long", "text": "string"})
    rows = training_rows(docs, labels, held_out, most)

    def encode(batches):  # word buckets only: the texts themselves do not travel to the driver
        for part in tk.slices(batches):
            words = tk.Words(tk.LOWER[tk.flat(part.column(1))[0]], tk.flat(part.column(1))[1], tk.ALNUM_WORD)
            ids = ConvText.buckets(words).astype("<u2")
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array([ids[a:b].tobytes() for a, b in zip(words.row, words.row[1:])], pa.binary())], ["doc_id", "toxic", "ids"])

    def learn(batches):
        found = sorted(x for b in batches for x in zip(*(c.to_pylist() for c in b.columns)))
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(_learnt(found))], pa.binary())], ["model"])

    made = rows.mapInArrow(encode, "doc_id long, toxic int, ids binary").repartition(1).mapInArrow(learn, "model binary").collect()  # one row, some 2 MB
    return pickle.loads(made[0][0]) if made else _learnt([])


def _learnt(found: list[tuple[int, int, bytes]]) -> ConvText:
    """The network of rows of doc_id, label and word buckets, in that order."""
    flat = np.frombuffer(b"".join(x[2] for x in found), "<u2").reshape(-1, len(PARTS))
    bounds = np.concatenate(([0], np.cumsum([len(x[2]) // (2 * len(PARTS)) for x in found]))).astype(np.int64)
    return ConvText().train(flat, bounds, np.array([x[1] for x in found], np.float32))


class Prepared:
    """A trained network on its way to the workers: its weights are broadcast once (4 bytes for each of BUCKETS x DIM), and
    each worker folds them into a table for itself."""

    def __init__(self, packed):
        self.packed = packed


def prepared(model: ConvText, spark) -> Prepared:
    return Prepared(spark.sparkContext.broadcast(model))


def scored(docs: DataFrame, model: ConvText | Prepared, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, score, and the columns of keep, of every row."""
    tk.bounded_batches(docs.sparkSession)
    schema = {"doc_id": "long", "text": "string"}
    docs = docs.select(*[docs[c].cast(t).alias(c) for c, t in schema.items()], *[docs[c] for c in keep if c not in schema and c != "score"])
    kept = [c for c in keep if c not in ("doc_id", "score")]
    out = "doc_id long, score double" + "".join(f", `{c}` {docs.schema[c].dataType.simpleString()}" for c in kept)
    packed = (model if isinstance(model, Prepared) else prepared(model, docs.sparkSession)).packed

    def run(batches):
        net = packed.value
        responses = net.folded()
        for part in tk.slices(batches, limit=SLICE):
            buf, off = tk.flat(part.column(1))
            words = tk.Words(tk.LOWER[buf], off, tk.ALNUM_WORD)
            score = net.score(ConvText.buckets(words), words.row, responses)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(score, pa.float64()), *[part.column(part.schema.get_field_index(c)) for c in kept]], ["doc_id", "score", *kept])

    return docs.mapInArrow(run, out)


def calibrating(doc_id):
    """The fold whose labels set thresholds: neither trained on nor held out."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 8 == 3, F.lit(False))


def reserved(doc_id):
    """Rows that are never trained on: the held-out fold and the one that calibrates."""
    return in_fold(doc_id) | calibrating(doc_id)


def calibration_scores(docs: DataFrame, labels: DataFrame, model: ConvText) -> DataFrame:
    """doc_id, lang, score of every labelled row of the calibrating fold, which the model has not seen."""
    lang = docs["lang"].cast("string") if "lang" in docs.columns else F.lit(None).cast("string")
    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"), lang.alias("lang"))
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "toxic").filter("toxic is not null").select("doc_id").distinct()
    return scored(rows.filter(calibrating(F.col("doc_id"))).join(known.filter(calibrating(F.col("doc_id"))), "doc_id", "left_semi"), model, ("lang",))


def language_thresholds(scores: DataFrame, labels: DataFrame, floor: float = THRESHOLD, least: int = 20) -> dict[str, float]:
    """For each language the threshold, of a grid from floor up, that balances precision and recall best (F1; ties: the lowest).

    scores: doc_id, lang, score. A language with fewer labelled rows of class 1 than least takes the threshold of all
    languages; without any such row that is floor. Counts cover all rows.
    """
    grid = [round(floor + 0.05 * i, 2) for i in range(int((0.95 - floor) / 0.05) + 1)]
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).filter("toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    rows = scores.select("doc_id", "lang", "score").join(known, "doc_id")
    sums = [F.sum(F.when(F.col("score") >= g, c)).alias(f"{n}{i}") for i, g in enumerate(grid) for n, c in (("hit", F.col("toxic")), ("all", F.lit(1)))]
    found = rows.groupBy(F.coalesce("lang", F.lit("")).alias("lang")).agg(F.sum("toxic").alias("bad"), *sums).collect()  # one row per language

    def best(bad: int, counts) -> float:
        return max(zip(grid, counts), key=lambda x: (2 * x[1][0] / (x[1][1] + bad), -x[0]))[0]

    per = {r["lang"]: (r["bad"], [(r[f"hit{i}"] or 0, r[f"all{i}"] or 0) for i in range(len(grid))]) for r in found}
    bad = sum(b for b, _ in per.values())
    default = best(bad, [tuple(map(sum, zip(*(c[i] for _, c in per.values())))) for i in range(len(grid))]) if bad else floor
    return {"*": default} | {lang: best(b, c) if b >= least else default for lang, (b, c) in per.items()}


def limit_of(limits: dict[str, float], lang):
    """The threshold of each row's language, as a column; at most one entry for each language in limits."""
    default = F.lit(limits["*"])
    entries = [F.lit(x) for k, v in limits.items() if k != "*" for x in (k, v)]
    return F.coalesce(F.create_map(*entries)[F.coalesce(lang, F.lit(""))], default) if entries else default


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted, lang_threshold, toxic (score at or over its language's threshold) of every row."""
    model = fit(docs, labels, reserved)
    lang = docs["lang"].cast("string") if "lang" in docs.columns else F.lit(None).cast("string")
    shared = prepared(model, docs.sparkSession)
    limits = language_thresholds(calibration_scores(docs, labels, shared), labels)
    rows = scored(docs.select(docs["doc_id"], docs["text"], lang.alias("lang")), shared, ("lang",))
    limit = limit_of(limits, F.col("lang"))
    return rows.select("doc_id", in_fold(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), limit.alias("lang_threshold"), (F.col("score") >= limit).alias("toxic"))
