import hashlib
import random

import numpy as np

from edgemine.llm import repeats
from edgemine.llm.repeats import LevelFamily, without_repeats


def brute(rows, length):
    seen, out = set(), {}
    for doc, text in sorted(rows):
        data = (text or "").encode()
        cover = bytearray(len(data))
        for i in range(len(data) - length + 1):
            w = data[i : i + length]
            if w in seen:
                cover[i : i + length] = b"\x01" * length
            seen.add(w)
        kept = bytes(b for b, c in zip(data, cover) if not c)
        spans = sum(1 for i, c in enumerate(cover) if c and (i == 0 or not cover[i - 1]))
        out[doc] = (len(data), sum(cover), spans, hashlib.sha256(kept).hexdigest())
    return out


def corpus(rng):
    letters = "abcdefghij é"
    word = lambda n: "".join(rng.choice(letters) for _ in range(n))
    passages = [word(rng.choice([90, 99, 100, 101, 130, 400])) for _ in range(12)]
    texts = []
    for _ in range(120):
        parts = []
        for _ in range(rng.randrange(5)):
            p = rng.choice(passages)
            a = rng.choice([0, 0, rng.randrange(40)])
            parts += [p[a : len(p) - rng.choice([0, 0, rng.randrange(40)])], word(rng.randrange(30))]
        texts.append("".join(parts))
    return texts + ["", None, "z" * 350, "z" * 99, "z" * 100, "abc" * 300, texts[3], texts[3]]


def test_against_brute_force(spark):
    rows = list(enumerate(corpus(random.Random(5))))
    for parts in (1, 7):
        df = spark.createDataFrame(rows, "doc_id long, text string").repartition(parts)
        got = {r[0]: tuple(r[1:]) for r in without_repeats(df, digest=True).collect()}
        assert got == brute(rows, 100)
    plain = {r.doc_id: r for r in without_repeats(df).collect()}
    text = rows[127][1].encode()
    gone = plain[127].removed
    assert sum(x.end - x.begin for x in gone) == plain[127].n_removed and len(plain[127].kept) == len(text) - plain[127].n_removed


def test_long_texts_in_pieces(spark, monkeypatch):
    monkeypatch.setattr(repeats, "SEGMENT", 300)
    data = [np.frombuffer((t or "").encode(), np.uint8) for t in corpus(random.Random(6))]
    offs = np.cumsum([0, *map(len, data)])
    whole = np.concatenate(data)
    covered = set()
    for row, start, span, _, _ in repeats.suffix_runs(whole, offs, 100):
        for r, s, n in zip(row, start, span):
            assert not covered & {(r, s + i) for i in range(n)} or n
            covered |= {(int(r), int(s) + i) for i in range(n)}
    assert covered == {(r, i) for r, d in enumerate(data) for i in range(len(d) - 99)}


def test_family_keeps_the_earliest():
    rng, family, places, late = np.random.default_rng(1), LevelFamily(), {}, []
    for _ in range(30):
        n = int(rng.integers(1, 50))
        mark, doc = rng.integers(0, 60, n).astype(np.uint64), rng.integers(0, 1000, n)
        pos = rng.integers(0, 3, n)
        for m, d, p in zip(mark, doc, pos):
            places.setdefault(int(m), set()).add((int(d), int(p)))
        d, p = family.add([mark, doc, pos])
        late += list(zip(d.tolist(), p.tolist()))
    kept = {int(m): (int(d), int(p)) for level in family.levels for m, d, p in zip(*level)}
    assert kept == {m: min(x) for m, x in places.items()}
    assert set(late) >= {x for m, all_ in places.items() for x in all_ - {min(all_)}} - {min(x) for x in places.values()}
    sizes = [len(level[0]) for level in family.levels]
    assert all(a > 2 * b for a, b in zip(sizes, sizes[1:]))


def test_defined_cases(spark):
    long = "".join(chr(97 + i % 7) + str(i) for i in range(200))
    rows = [(None, long), (2, long), (2, long), (None, None), (None, long)]
    got = sorted(((str(r.doc_id), r.n_removed, r.n_bytes) for r in without_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()))
    n = len(long)
    assert got == [("2", 0, n), ("2", 0, n), ("None", 0, 0), ("None", n, n), ("None", n, n)]
    assert without_repeats(spark.createDataFrame([], "doc_id long, text string"), digest=True).count() == 0
