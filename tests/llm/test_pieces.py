import random

import pytest

from edgemine.llm import pieces

spm = pytest.importorskip("sentencepiece")


@pytest.fixture(scope="module")
def library():
    return spm.SentencePieceProcessor(model_file=pieces.MODEL)


@pytest.fixture(scope="module")
def model():
    with open(pieces.MODEL, "rb") as f:
        return pieces.Model(f.read())


CASES = ["", "a", " ", "  a  b ", "\n\n x\n", "café naïve über", "x" * 700, "abc" * 5000, "中文\U0001f600\u0000y", "tab\tand\rreturn", "1234567 3.14", "▁", "The quick brown fox"]


def test_same_ids_as_the_library(library, model):
    rng = random.Random(2)
    texts = CASES + ["".join(rng.choice("etaoin shrdlu\n  ,.XYZ12é文") for _ in range(rng.randrange(400))) for _ in range(150)]
    encoder = pieces.Encoder(model)
    for text, ids in zip(texts, encoder.encode(texts)):
        assert ids.tolist() == library.encode(text), text
        assert pieces.decode(model, ids).decode() == text.replace("▁", " ")


def test_long_segments_without_a_space(library, model):
    rng = random.Random(4)
    for letters in ("ab", "abcdefghijklmnopqrstuvwxyz", "etaoinshrdlu", "0123456789abcdef", "aAbB中文é\u0000", "ACGT", "xyz\U0001f600-_="):
        for n in (257, 300, 4000):
            text = "".join(rng.choice(letters) for _ in range(n))
            assert pieces.Encoder(model).encode([text])[0].tolist() == library.encode(text)


def test_a_spaceless_text_of_many_blocks_stays_small(spark, library):
    text = "etaoinshrdlu" * 100_000
    docs = spark.createDataFrame([(1, text), (2, "short text")], "doc_id long, text string")
    got = {r.doc_id: r for r in pieces.encoded(docs).collect()}
    assert got[1].ids == library.encode(text) and got[2].ids == library.encode("short text")
    assert all(r.round_trip for r in pieces.encoded(docs, digests=True).collect())


def test_forgetting_segments_changes_nothing(model, library, monkeypatch):
    monkeypatch.setattr(pieces, "KNOWN", 40)
    encoder = pieces.Encoder(model)
    texts = [f"word{i} and word{i % 7} again\n" * 3 for i in range(60)]
    for k in range(0, 60, 10):
        assert [x.tolist() for x in encoder.encode(texts[k : k + 10])] == library.encode(texts[k : k + 10])


def test_edges_are_all_occurrences(model):
    import numpy as np

    text = "▁the▁then\0in▁the"
    table = pieces.edges(model, np.array([ord(c) for c in text], np.int64))
    known = set(model.pieces)
    for i in range(len(text)):
        for n in range(1, model.longest + 1):
            piece = text[i : i + n]
            assert (table[i, n] >= 0) == (len(piece) == n and piece in known)
            assert table[i, n] < 0 or model.pieces[table[i, n]] == piece


def test_on_tables(spark, library):
    rows = [(1, "Hello  world\n", "x"), (1, "Hello  world\n", "x"), (None, None, None), (3, "", "y")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, extra string")
    out = pieces.encoded(docs)
    assert [r.ids for r in out.where("doc_id = 1").collect()] == [library.encode("Hello  world\n")] * 2
    assert sorted((str(r.doc_id), r.text) for r in pieces.decoded(out.drop("text")).collect()) == [("1", "Hello  world\n")] * 2 + [("3", ""), ("None", "")]
    assert all(r.round_trip for r in pieces.encoded(docs, digests=True).collect())
    with pytest.raises(ValueError):
        pieces.encoded(docs.withColumn("ids", docs.doc_id))
    assert pieces.encoded(docs.limit(0)).count() == 0
