"""The corpus pipeline, stage by stage and as a whole, against a brute-force chain."""

import random
import re
import zlib
from collections import defaultdict
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from schemahist.llm import toxicity
from schemahist.llm import textkit as tk

PLAIN = re.compile(r"[^\x20\x09-\x0D]+")
ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
STATED = "doc_id long, text string, lang string, source string, n_chars long"


def lower(t):
    return re.sub("[A-Z]", lambda m: m.group().lower(), t or "")


def prose(r, n):
    return " ".join(f"w{r.randrange(900)}" for _ in range(n))


@pytest.fixture(scope="module")
def corpus(spark):
    """A folder of tables with toxic documents, exact and near copies, passages of test items, personal data, nulls."""
    r = random.Random(12)
    items = [prose(r, 30) for _ in range(5)]
    rows, labels = [], []
    for i in range(400):
        t = prose(r, r.randrange(30, 70)).split()
        if i % 5 == 0:
            t.insert(r.randrange(len(t)), ("vile", "foulest", "rotten")[i % 3])
        rows.append([i, " ".join(t), "en" if i % 2 else "de"])
        labels.append((i, i % 2, int(i % 5 == 0)))
    for i in range(400, 430):  # near copies in clusters around three texts
        t = rows[401 % 7 + (i % 3)][1].split()
        for _ in range(i % 4):
            t[r.randrange(len(t))] = f"x{r.randrange(99)}"
        rows.append([i, " ".join(t), "en"])
    rows += [[430, f"{prose(r, 40)} {items[0]} {prose(r, 40)}", "de"], [431, items[1], "en"], [432, f"Mail anna.meier@example.com or call +49 30 1234567 {prose(r, 30)}", "en"]]
    rows += [[433, f"Mail anna.meier@example.com again {prose(r, 30)}", "fr"], [434, None, "en"], [435, "", None], [None, f"{prose(r, 20)}", "en"], [None, None, None], [436, "vile " * 3, "en"], [437, prose(r, 3000), "es"]]
    where = tk.shared_dir(spark)
    spark.createDataFrame([(a, b, c, "s", len(b or "")) for a, b, c in rows], STATED).repartition(3).write.parquet(f"{where}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{where}/labels.parquet")
    spark.createDataFrame(list(enumerate(items)), "item_id long, text string").write.parquet(f"{where}/benchmark.parquet")
    return where, items


def run_stage(spark, k, docs, where):
    return tk.staged(corpus_pipeline.STAGES[k][1](spark, docs, where))


@pytest.fixture(scope="module")
def stages(spark, corpus):
    where, _ = corpus
    out = [spark.read.parquet(f"{where}/documents.parquet")]
    for k in range(len(corpus_pipeline.STAGES)):
        out.append(run_stage(spark, k, out[-1], where))
    return out


def texts(df):
    return sorted(((r.doc_id, r.text) for r in df.collect()), key=lambda x: (x[0] is None, x[0] or 0, x[1] or ""))


def test_toxic_documents_go_by_language(spark, corpus, stages):
    """The scores of the network, one text at a time, against thresholds counted by hand."""
    where, _ = corpus
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{where}/labels.parquet").collect()}
    model = toxicity.fit(stages[0], spark.read.parquet(f"{where}/labels.parquet"), toxicity.reserved)

    def score(t):
        words = tk.Words(tk.LOWER[np.frombuffer((t or "").encode(), np.uint8)], np.array([0, len((t or "").encode())]), tk.ALNUM_WORD)
        return float(model.score(model.buckets(words), words.row)[0])

    rows = [(r, score(r.text)) for r in stages[0].collect()]
    fold = [(r.lang, s, labels[r.doc_id]) for r, s in rows if r.doc_id in labels and zlib.crc32(str(r.doc_id).encode()) % 8 == 3]

    def best(own):
        grid = [round(0.3 + 0.05 * k, 2) for k in range(14)]
        f1 = lambda g: 2 * sum(y for _, s, y in own if s >= g) / (sum(s >= g for _, s, _ in own) + sum(y for *_, y in own))
        return max(grid, key=lambda g: (f1(g), -g))

    whole = best(fold)
    limits = {lang: best(own) if sum(y for *_, y in own) >= 20 else whole for lang in ("en", "de") for own in [[x for x in fold if x[0] == lang]]}
    want = sorted(((r.doc_id, r.text) for r, s in rows if s < limits.get(r.lang, whole)), key=lambda x: (x[0] is None, x[0] or 0, x[1] or ""))
    assert texts(stages[1]) == want and {None, 434, 435} <= {i for i, _ in want}
    gone = {r.doc_id for r, _ in rows} - {i for i, _ in want}
    assert sum(labels.get(i, 0) for i in gone) >= 0.9 * sum(labels.values()) and sum(not labels.get(i, 1) for i in gone) <= 0.03 * len(labels)


def test_one_of_each_group_stays(stages):
    def shingles(t):
        w = PLAIN.findall(lower(t))
        return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()

    rows = texts(stages[1])
    sets = {i: shingles(t) for i, t in rows if i is not None}
    parent = {i: i for i in sets}

    def find(x):
        return x if parent[x] == x else find(parent[x])

    for a, b in combinations(sorted(sets), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            x, y = sorted((find(a), find(b)))
            parent[y] = x
    assert texts(stages[2]) == [(i, t) for i, t in rows if i is None or find(i) == i]
    assert len(texts(stages[2])) < len(rows)


def test_passages_of_items_are_cut(corpus, stages):
    windows = {tuple(w[k : k + 10]) for item in corpus[1] for w in [item.split()] for k in range(len(w) - 9)}
    want = []
    for i, t in texts(stages[2]):
        w, hit = ALNUM.findall(lower(t)), set()
        for k in range(len(w) - 9):
            if tuple(w[k : k + 10]) in windows:
                hit |= set(range(k, k + 10))
        if len(hit) <= 0.5 * len(w):
            want.append((i, " ".join(x for k, x in enumerate(w) if k not in hit)))
    got = [(i, " ".join(ALNUM.findall(lower(t)))) for i, t in texts(stages[3])]
    assert got == want and 431 not in dict(got) and len(dict(got)[430].split()) == 80


def test_personal_data_is_replaced_alike(stages):
    before, after = texts(stages[3]), dict(texts(stages[4]))
    assert len(before) == len(texts(stages[4]))
    for i, t in before:
        if i not in (432, 433, None):
            assert after[i] == t
    mails = [re.search(r"\S+@\S+", after[i])[0] for i in (432, 433)]
    assert mails[0] == mails[1] != "anna.meier@example.com" and "1234567" not in after[432]
    assert after[432].split()[-30:] == dict(before)[432].split()[-30:]


def test_pieces_hold_every_token_once(stages):
    from schemahist import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    ids = defaultdict(list)
    for i, t in texts(stages[4]):
        ids[i].append([*tok.encode(t or "", add_special_tokens=False).ids, 0])
    pieces, sequences = defaultdict(list), defaultdict(list)
    for p in stages[5].collect():
        pieces[p.doc_id].append(p)
        sequences[p.sequence_id].append((p.offset, p.length))
    assert pieces.keys() == ids.keys()
    for i, own in pieces.items():
        if i is None or len(ids[i]) > 1:
            assert sum(p.length for p in own) == sum(map(len, ids[i]))
            continue
        at = 0
        for p in sorted(own, key=lambda p: p.start):
            part = ids[i][0][at : at + p.length]
            assert p.start == at and p.doc_tokens == len(ids[i][0]) and p.ids_crc32 == zlib.crc32(np.array(part, "<u4").tobytes())
            at += p.length
        assert at == len(ids[i][0])
    for own in sequences.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 1024


def test_the_run_equals_its_stages(spark, corpus, stages):
    whole = corpus_pipeline.run(spark, corpus[0])
    count = lambda df: sorted((str(r.doc_id), r.start, r.length, r.ids_crc32) for r in df.collect())
    assert sorted(x[0] for x in count(whole)) == sorted(x[0] for x in count(stages[5]))
    total = lambda df: df.agg(F.sum("length"), F.countDistinct("doc_id")).first()
    assert tuple(total(whole)) == tuple(total(stages[5]))
