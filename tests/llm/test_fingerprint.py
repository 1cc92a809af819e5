import hashlib
import random

from pyspark.sql import functions as F

from edgemine.llm import fingerprint as fp


def test_next_and_edited(spark, monkeypatch):
    monkeypatch.setattr(fp, "BUCKET", 3)
    monkeypatch.setattr(fp, "KNOTS", 4)
    rng = random.Random(4)
    ids = sorted(rng.sample([*range(-50, 50), 2**62, -(2**62)], 60))
    texts = {i: "".join(rng.choice("ab. é\n") for _ in range(rng.randrange(40))) for i in ids}
    rows = [(i, texts[i] or None, "x") for i in ids]
    got = {r.doc_id: r for r in fp.compared(spark.createDataFrame(rows, "doc_id long, text string, fingerprint string").repartition(5)).collect()}
    down = ids[::-1]
    for i, j in zip(down, down[1:] + down[:1]):
        t, half = texts[i], len(texts[i]) // 2
        assert got[i].n_chars == len(t)
        assert got[i].edited_sha256 == hashlib.sha256((t[: len(t) - half] + texts[j][:half]).encode()).hexdigest()
        assert 0 <= got[i].near_edited <= 1 and 0 <= got[i].near_next <= 1


def test_sum_is_order_free_and_incremental(spark):
    df = spark.createDataFrame([(["a. ", "b.", "c", "a. "], ["b.", "c"], ["a. ", "a. "], ["c", "a. ", "b.", "a. "])], "x array<string>, y array<string>, z array<string>, w array<string>")
    x, y, z, w = (fp.summed(F.col(c)) for c in "xyzw")
    row = df.select((x == w).alias("same"), (fp.joined(y, z) == x).alias("put"), (fp.joined(x, z, -1) == y).alias("taken"), (x == y).alias("other"), fp.likeness(x, w).alias("one"), fp.likeness(x, z).alias("some")).first()
    assert row.same and row.put and row.taken and not row.other and row.one == 1.0 and 0.2 < row.some < 1


def test_likeness_follows_the_shared_part(spark):
    rng = random.Random(7)
    sentence = lambda: "".join(rng.choice("abcdefgh ") for _ in range(40)) + "."
    rows = []
    for i in range(40):
        whole = [sentence() for _ in range(60)]
        rows.append((i, "".join(whole)))
    got = fp.compared(spark.createDataFrame(rows, "doc_id long, text string")).agg(F.avg("near_edited"), F.min("near_edited"), F.avg("near_next")).first()
    assert 0.4 < got[0] < 0.6 and got[2] < 0.15


def test_defined_cases(spark):
    rows = [(None, "a"), (None, None), (1, "a"), (1, "a"), (2, ""), (3, "x." * 100000)]
    got = fp.compared(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == 6 and len({r.fingerprint for r in got if r.n_chars == 1}) == 1
    assert {r.fingerprint for r in got if r.n_chars == 0} == {"0" * 16 * (5 + fp.LONGS)}
    assert fp.compared(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    only = fp.compared(spark.createDataFrame([(5, "ab")], "doc_id long, text string")).first()
    assert only.edited_sha256 == hashlib.sha256(b"aa").hexdigest()


def by_hand(text):
    """The fingerprint from its definition, with another implementation of the hash."""
    import re
    import struct

    import xxhash

    def hashed(p, seed):
        return xxhash.xxh64_intdigest(struct.pack("<i", seed), xxhash.xxh64_intdigest(p.encode(), 42))

    items = re.findall(r"[^.!?\n]+[.!?\n]*|[.!?\n]+", text or "")
    a, b = [hashed(p, 1) for p in items], [hashed(p, 2) for p in items]
    spread = sum(1 << fp.WIDTH * k for k in range(fp.PER_LONG))
    parts = [len(items)]
    parts += [sum(part(h) for h in x) for x in (a, b) for part in (lambda h: h & 0xFFFFFFFF, lambda h: h >> 32)]
    parts += [sum((h >> k) & spread for h in a) for k in range(fp.WIDTH)] + [sum(h >> 63 for h in a)]
    bits = [sum(2 * ((h >> k) & 1) - 1 for h in a) for k in range(64)]
    return "".join(f"{p % (1 << 62):016x}" for p in parts), bits


def test_fingerprints_and_likeness_by_hand(spark):
    texts = ["", None, "One line.\nTwo lines! Three? é\n", "same same same.", "same.\nsame.\nsame.", "\n\n..", "a long one " * 300 + ".", "中文。没有 dots", "One line.\nTwo lines! Four? é\n"]
    rows = [(10 * i, t) for i, t in enumerate(texts)]
    got = {r.doc_id: r for r in fp.compared(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    order = sorted(rows, reverse=True)

    def cosine(x, y):
        if by_hand(x)[0] == by_hand(y)[0]:
            return 1.0
        p, q = by_hand(x)[1], by_hand(y)[1]
        size = (sum(v * v for v in p) * sum(v * v for v in q)) ** 0.5
        return max(0.0, min(1.0, sum(v * w for v, w in zip(p, q)) / size)) if size else 0.0

    for k, (i, text) in enumerate(order):
        text, after = text or "", order[(k + 1) % len(order)][1] or ""
        half = len(text) // 2
        edited = text[: len(text) - half] + after[:half]
        assert got[i].fingerprint == by_hand(text)[0] and got[i].edited_fingerprint == by_hand(edited)[0]
        assert abs(got[i].near_edited - cosine(text, edited)) < 1e-9 and abs(got[i].near_next - cosine(text, after)) < 1e-9
