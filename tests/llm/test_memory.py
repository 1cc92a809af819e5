"""What a Python worker holds: small parts at a time, and nothing of a step that has ended."""

import random
import tracemalloc

import numpy as np

from edgemine.llm import pieces, words


def test_release_gives_the_powers_back():
    before = words.prefix(np.arange(200, dtype=np.uint8))
    words.powers(1 << 20)
    words.release()
    assert max(map(len, words._POW.values())) == 1
    assert (words.prefix(np.arange(200, dtype=np.uint8)) == before).all()


def test_encoding_takes_a_few_times_its_part():
    rng = random.Random(6)
    texts = [" ".join("".join(rng.choice("etaoinshrdlu") for _ in range(6)) for _ in range(300)) for _ in range(1000)]
    with open(pieces.MODEL, "rb") as f:
        encoder = pieces.Encoder(pieces.model_of(f.read()))
    tracemalloc.start()
    try:
        for at, upto in pieces._groups([len(t) for t in texts]):
            encoder.encode(texts[at:upto])
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert peak < 70 << 20
