"""Inputs of a size or form that once got less than the whole job, against brute-force versions."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest

from schemahist.llm import anchors, decontam, katz, pii, suffixes


@pytest.mark.parametrize("floor", [20, 10**9])
def test_hot_words_with_frequent_successors_only(spark, monkeypatch, floor):
    """A line in most documents: whether its words are spread or not, half a count is set aside for what never follows them."""
    for name, v in (("SLICE", 1500), ("PART_BYTES", 1500), ("TABLE_BYTES", 4000), ("HOT_SHARE", 1e-4), ("HOT_FLOOR", floor)):
        monkeypatch.setattr(katz, name, v)
    r = random.Random(5)
    line = lambda i: f"all rights {('are', 'stay', 'remain')[i % 3]} reserved"
    docs = [(i, " ".join([*(f"w{r.randrange(60)}" for _ in range(12)), line(i), *(f"w{r.randrange(60)}" for _ in range(5))])) for i in range(150)]
    held = {i: zlib.crc32(str(i).encode()) % 10 == 0 for i in range(400)}
    docs += [(i, f"all {w} rights reserved are all rights" if i % 2 else "w1 all") for i, w in zip([i for i in range(150, 400) if held[i]], ["w3", "never", "rights", "w9", "w10", "other"])]
    uni, bi = Counter(), defaultdict(Counter)
    for i, t in docs:
        if not held[i]:
            w = [*t.split(), "\0"]
            uni.update(w)
            for a, b in zip(["\1", *w], w):
                bi[a][b] += 1
    assert min(bi["all"].values()) > 5 and min(bi["rights"].values()) > 5 and len(bi["rights"]) == 3
    z = sum(uni.values()) + 0.1 * (len(uni) + 1)
    counts = Counter(c for x in bi.values() for c in x.values())
    d = katz.discounts(np.array([counts[k] for k in range(1, 7)]))

    def p(a, b):
        own = bi[a]
        size, low = sum(own.values()), [c for c in own.values() if c <= 5]
        if b in own:
            return (d[own[b] - 1] if own[b] <= 5 else 1) * own[b] / (size if low else size + 0.5)
        free = sum((1 - d[c - 1]) * c for c in low) / size if low else 0.5 / (size + 0.5)
        return free / (1 - sum(uni[x] + 0.1 for x in own) / z) * (uni[b] + 0.1) / z

    text = dict(docs)
    got = {x.doc_id: x.score for x in katz.score(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got.keys() == text.keys() and all(map(math.isfinite, got.values()))
    for i, t in docs:
        w = [*t.split(), "\0"]
        pairs = [(a, b) for a, b in zip(["\1", *w], w)]
        want = sum(math.log10(p(a, b) if a in bi else (uni[b] + 0.1) / z) for a, b in pairs)
        assert math.isclose(got[i], want, rel_tol=1e-6)


def test_surrogates_of_many_names(spark, monkeypatch):
    """More names than three family names can tell apart, and mail addresses that have no letters to exchange."""
    monkeypatch.setattr(pii, "FAMILY", {k: v[:2] for k, v in pii.FAMILY.items()})  # 6 * 2 ** 3 names of the old form
    names = [f"Анна {a}{b}{c}" for a in "АБВГД" for b in "аеиоу" for c in ("рк", "лм", "нт")]
    mails = ["_@-.com", "%@-.com", "_@%.com", *(f"{a}@{b}.de" for a in "0123456789" for b in "0123456789")]
    found = [*names, *(m for m in mails if "%." not in m)]
    got = {r.doc_id: r for r in pii.pseudonymise(spark.createDataFrame(list(enumerate(found)), "doc_id long, text string")).collect()}
    out = [got[i].text for i in range(len(found))]
    nameless = pii.pseudonymise(spark.createDataFrame([(None, t) for t in found], "doc_id long, text string")).collect()
    assert sorted(r.text for r in nameless) == sorted(out)
    assert all(r.n_entities == 1 and r.changed for r in got.values())
    assert len(set(out)) == len(found) and not set(out) & set(found)
    assert all(x.split(" ")[0] in pii.FEMALE["cyrillic"] for x in out[: len(names)]) and all(x.endswith(y[-3:]) and "@" in x for x, y in zip(out[len(names) :], found[len(names) :]))


@pytest.mark.parametrize("block", [1 << 24, 60])
def test_decontamination_keeps_every_row(spark, monkeypatch, block):
    """Rows without doc_id and rows that share one are judged and cut one by one, however many blocks the items take."""
    monkeypatch.setattr(decontam, "BLOCK_BYTES", block)
    r = random.Random(11)
    prose = lambda n: " ".join(f"v{r.randrange(300)}" for _ in range(n))
    items = [prose(14) for _ in range(4)]
    a, b = prose(40), prose(30)
    rows = [
        (None, f"{a} {items[0]} {b}"), (None, f"{items[1]} {a} {items[2]}"), (None, None), (None, a),
        (7, f"{a} {items[3]} {items[0]} {b}"), (7, f"{items[2]} {b}"), (7, f"{items[2]} {b}"), (7, ""), (8, items[1]), (9, b),
    ]
    want = []
    for n, (i, t) in enumerate(rows):
        w, hit = (t or "").split(), set()
        for item in items:
            x = item.split()
            for k in range(len(w) - 9):
                if any(w[k : k + 10] == x[j : j + 10] for j in range(len(x) - 9)):
                    hit |= set(range(k, k + 10))
        named = sum(item in " ".join(w) for item in items)
        want.append((str(i), n, " ".join(x for k, x in enumerate(w) if k not in hit), len(hit), len(w), named, len(hit) > 0.5 * len(w)))
    docs = spark.createDataFrame([(i, t, n) for n, (i, t) in enumerate(rows)], "doc_id long, text string, place int")
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    got = decontam.decontaminate(docs, bench, keep=("place",)).collect()
    assert sorted((str(x.doc_id), x.place, " ".join((x.text or "").split()), x.n_hit, x.n_words, len(x["items"]), x.rejected) for x in got) == sorted(want)
    assert {x.place for x in got if x.text is None} == {2}
    short = sorted((str(x.doc_id), x.n_hit, x.n_words) for x in decontam.digest(docs, bench).collect())
    assert short == sorted((i, hit, n) for i, _, _, hit, n, *_ in want)


@pytest.mark.parametrize(("every", "last"), [(True, [(50, 9)]), (True, [(50, 9), (50, 10)]), (False, [(50, 9)])])
def test_last_piece_of_a_large_name(monkeypatch, every, last):
    """Spans of a name that comes in pieces all go on, also those of a last piece with one span or repeated spans only."""
    monkeypatch.setattr(anchors, "PIECE", 4)
    rows = lambda xs: anchors.batch(name=[x for x, *_ in xs], span=[x for _, x, _ in xs], row=[x for *_, x in xs], s=[0] * len(xs), n=[1] * len(xs), kind=pa.array([suffixes.LONE] * len(xs), pa.int32()))
    first = rows([(1, k, k) for k in range(10, 14)])
    tail = rows([(1, span, row) for span, row in last])
    out = [b for b in suffixes._settled(60, False, every)(iter([first, tail, rows([(2, 70, 3)])]))]
    spans = {(n, s) for b in out for n, s, k in zip(b.column("name").to_pylist(), b.column("span").to_pylist(), b.column("kind").to_pylist()) if k != suffixes.DONE}
    assert spans == {(1, k) for k in (10, 11, 12, 13, 50)}


@pytest.mark.parametrize("mode", ["every", "later"])
@pytest.mark.parametrize("piece", [1, 3, 4, 7])
def test_suffix_dedup_in_pieces(spark, monkeypatch, piece, mode, width=60):
    """One hot passage with differing surroundings in many documents, its name cut into pieces of a few rows."""
    monkeypatch.setattr(anchors, "PIECE", piece)
    monkeypatch.setattr(suffixes, "GRAM", 20)
    monkeypatch.setattr(suffixes, "SLICE", 400)
    r = random.Random(8)
    word = lambda n: "".join(r.choice("abcdefghijkl") for _ in range(n))
    hot, wide = word(48), word(90)
    texts = [f"{word(40)}{wide[20:20 + 40 + i % 3 * 15] if i % 4 else wide}{word(40)}" if i % 2 else f"{word(5)}{'xy' * (i % 3)}{hot}{word(60)}" for i in range(22)]
    texts += [texts[0], texts[1], None, ""]
    raw = {i: (t or "").encode() for i, t in enumerate(texts)}
    places = defaultdict(list)
    for i in sorted(raw):
        for k in range(len(raw[i]) - width + 1):
            places[raw[i][k : k + width]].append((i, k))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    for x in suffixes._result(docs, width, True, mode).collect():
        b, gone = raw[x.doc_id], set()
        for k in range(len(b) - width + 1):
            found = places[b[k : k + width]]
            if len(found) > 1 and (mode == "every" or found[0] != (x.doc_id, k)):
                gone |= set(range(k, k + width))
        kept = bytes(c for j, c in enumerate(b) if j not in gone)
        assert (x.n_removed, x.kept_sha256) == (len(gone), hashlib.sha256(kept).hexdigest())


@pytest.mark.parametrize("large", [4 << 20, 300])
@pytest.mark.parametrize("piece", [2, 1 << 18])
def test_repeats_shorter_than_the_removed_ones(spark, monkeypatch, large, piece, width=60, least=36):
    """Bytes under repeated strings of either length, passages of many lengths inside texts and at their ends."""
    monkeypatch.setattr(anchors, "PIECE", piece)
    monkeypatch.setattr(suffixes, "LARGE", large)
    monkeypatch.setattr(suffixes, "GRAM", 20)
    r = random.Random(5)
    word = lambda n: "".join(r.choice("abcdefghijkl") for _ in range(n))
    texts = [None, "", word(30), word(200)]
    for n in (30, 35, 36, 37, 45, 59, 60, 61, 80, 150):
        passage, cut = word(n), word(7)
        texts += [f"{word(50)}{passage}{word(40)}", f"{word(33)}{passage}", f"{passage}{word(9)}{passage[:-3]}", f"{word(20)}{passage}{cut}{word(30)}", f"{passage}{cut}"]
    texts += [texts[4], "xy" * 50, "xyz" * 17, word(36)]
    texts.append(texts[-1])
    raw = [(t or "").encode() for t in texts]

    def covered(size):
        places = defaultdict(set)
        for i, b in enumerate(raw):
            for k in range(len(b) - size + 1):
                places[b[k : k + size]].add((i, k))
        return [{j for k in range(len(b) - size + 1) if len(places[b[k : k + size]]) > 1 for j in range(k, k + size)} for b in raw]

    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    gone, twice = covered(width), covered(least)
    got = sorted((x.doc_id, x.n_removed, x.n_repeated, x.kept_sha256) for x in suffixes.digest(docs, width, least).collect())
    assert got == [(i, len(a), len(c), hashlib.sha256(bytes(x for j, x in enumerate(b) if j not in a)).hexdigest()) for i, (b, a, c) in enumerate(zip(raw, gone, twice))]


def test_passages_of_51_words(spark):
    """Passages of 51 words, shorter than the 400 bytes that are removed, show in n_repeated; documents without one do not."""
    r = random.Random(6)
    words = lambda n: " ".join("".join(r.choice("abcdefghij") for _ in range(r.randint(3, 7))) for _ in range(n))
    passages = [words(51) for _ in range(8)]
    assert all(256 <= len(p) < 398 for p in passages)
    rows = [(i, f"{words(20 + i)} {passages[i % 8]} {words(30)}") for i in range(16)] + [(i, words(101 + i)) for i in range(16, 32)]
    got = {x.doc_id: x for x in suffixes.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(got[i].n_removed == 0 for i in got)
    assert all(len(passages[i % 8]) <= got[i].n_repeated < len(passages[i % 8]) + 12 for i in range(16)) and all(got[i].n_repeated == 0 for i in range(16, 32))


PHONES = ["+1 (415) 555-0199", "(415) 555-0199", "415-555-0199", "415.555.0199", "030 1234567", "(030) 1234567", "06 12 34 56 78", "0612345678", "+33 6 12 34 56 78", "+34 612 34 56 78", "+49 30 1234567", "+44 (0)20 7946 0958", "+4915112345678"]
CARDS = ["4111111111111111", "4222222222222", "3782 822463 10005", "378282246310005", "3056-930902-5904", "6304 0000 0000 0000 000", "6304000000000000000"]
SECRETS = ["Token: 0a1b2c3d4e5f6a7b", "PASSWORD = Abcdef0123456", "passwd:abcdefghij0123456789", 'token": "abcdefabcdef0123', 'token = "0123456789abcdef']
PEOPLE = ["William Turner", "Marie Dubois", "Екатерина Волкова", "Jürgen Klein", "Mary Poppins"]
CLEAN = ["2024-01-02 10:20:30", "version 1.2.3 of 100 200", "tokens are passwords", "a 555-0199 b", "in 1999 and 2000 1234", "The William said", "12,345,678.90"]


def test_forms_of_personal_data(spark):
    """Every form that the docstring lists is found whole and keeps its format; other numbers and words stay."""
    found = [*PHONES, *CARDS, *SECRETS, *PEOPLE]
    rows = list(enumerate([*(f"see {x}, then" for x in found), *CLEAN]))
    got = {r.doc_id: r for r in pii.pseudonymise(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    shape = lambda x: re.sub(r"[A-Z]", "A", re.sub(r"[a-z]", "a", re.sub(r"\d", "0", x)))
    for i, x in enumerate(found):
        out = re.fullmatch("see (.*), then", got[i].text)[1]
        assert got[i].n_entities == 1 and out != x, x
        if x in PEOPLE:
            assert x.split()[0] not in out.split()[1:] and x.split()[1] not in out and out.split()[0] in {n for names, _, known in pii.KNOWN if x.split()[0] in known for n in names}
        else:
            assert shape(out) == shape(x)
        if x in CARDS:
            digits = [int(c) for c in re.sub(r"\D", "", out)][::-1]
            assert (sum(digits[::2]) + sum(sum(divmod(2 * k, 10)) for k in digits[1::2])) % 10 == 0
        if x in SECRETS:
            assert re.match(r"\W*\w+\W+", out)[0] == re.match(r"\W*\w+\W+", x)[0]
    for i, x in enumerate(CLEAN, len(found)):
        assert got[i].text == x and got[i].n_entities == 0, x
