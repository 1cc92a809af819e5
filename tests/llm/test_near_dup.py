import random
import re

import numpy as np

from edgemine.llm.near_dup import _parities, near_duplicates

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute(rows, n, percent):
    sets = []
    for _, text in rows:
        w = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
        sets.append({tuple(w[i : i + n]) for i in range(len(w) - n + 1)} or ({tuple(w)} if w else set()))
    parent = {i: i for i, _ in rows}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = root(rows[a][0]), root(rows[b][0])
                parent[max(x, y)] = min(x, y)
    return {i: (len(s), root(i)) for (i, _), s in zip(rows, sets)}


def test_against_brute_force(spark):
    rng = random.Random(3)
    vocabulary = [f"w{i}" for i in range(300)]
    base = [[rng.choice(vocabulary) for _ in range(rng.choice([3, 20, 60]))] for _ in range(30)]
    texts = []
    for words in base:
        for _ in range(6):
            copy = list(words)
            for _ in range(rng.choice([0, 1, 2, 4])):
                copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
            texts.append(" ".join(copy))
    texts += ["", None, "  ", "one", "ONE", "one\ttwo", "x" * 200000, "x" * 200000]
    rng.shuffle(texts)
    rows = list(enumerate(texts))
    for n in (2, 5):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), n).collect()}
        assert got == brute(rows, n, 80)


def test_null_ids_and_empty_table(spark):
    rows = [(None, "a b c"), (None, "a b c"), (4, "a b c"), (3, "a b c"), (3, "a b c")]
    got = sorted((str(r.doc_id), str(r.component_id), r.kept) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 2).collect())
    assert got == [("3", "3", True), ("3", "3", True), ("4", "3", False), ("None", "None", True), ("None", "None", True)]
    assert near_duplicates(spark.createDataFrame([], "doc_id long, text string"), 2).count() == 0


def test_parity_sketch_never_exceeds_the_difference():
    rng = np.random.default_rng(5)
    for size, changed in ((1, 1), (40, 3), (150, 30), (5000, 900)):
        a = np.unique(rng.integers(0, 1 << 63, size, dtype=np.uint64))
        b = np.unique(np.concatenate([a[changed:], rng.integers(0, 1 << 63, changed, dtype=np.uint64)]))
        x, y = _parities([a, b]).view(np.uint64)
        assert np.bitwise_count(x ^ y).sum() <= len(np.setxor1d(a, b))
        assert not (_parities([a])[0] ^ _parities([a[::-1]])[0]).any()


def test_one_large_family_of_edited_copies(spark):
    rng = random.Random(8)
    vocabulary = [f"w{i}" for i in range(3000)]
    base = [rng.choice(vocabulary) for _ in range(120)]
    rows = []
    for i in range(300):
        copy = list(base)
        for _ in range(rng.randrange(0, 30)):
            copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
        rows.append((i, " ".join(copy)))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 2).collect()}
    assert got == brute(rows, 2, 80)
