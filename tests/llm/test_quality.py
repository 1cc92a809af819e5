import random
import re
from collections import Counter

import pytest

from edgemine.llm import quality

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute(text):
    text = text or ""
    words = WORD.findall(text)
    three = Counter(zip(words, words[1:], words[2:]))
    repeated = {j for i in range(len(words) - 2) if three[tuple(words[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    seen, later = set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            later += line in seen
            seen.add(line)
    counts = (len(words), sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), later, len(repeated))
    return (*counts, counts[0] < 50 or 100 * counts[4] > 50 * counts[0])


def texts(rng):
    make = lambda n, letters: "".join(rng.choice(letters) for _ in range(n))
    out = ["", None, " \n\t", "a", "é b c", "x" * 100000, "a b c a b c", "l\nl\nl\n\n\nl\r\n", "same line here\nsame line here", "w " * 5000]
    return out + [make(rng.randrange(900), letters) for letters in ("ab \n", "abcdefgh   \n", "aé中 \r\n\t\x0b\x0c", "#*$%&|<> ab") for _ in range(40)]


def test_counts_against_brute_force(spark):
    rows = [(i, t, "en", "s", "x") for i, t in enumerate(texts(random.Random(1)))]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_words string").repartition(3)
    got = {r.doc_id: (r.q.n_words, r.q.word_chars, r.q.n_symbols, r.q.n_dup_lines, r.q.n_repeat_words, r.q.base_failed) for r in quality.judged(df).collect()}
    assert got == {i: brute(t) for i, t, *_ in rows}


def test_thresholds_adapt_and_clean_documents_stay(spark, monkeypatch):
    monkeypatch.setattr(quality, "PRIOR", 5)
    rng = random.Random(2)
    word = lambda k: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randrange(2, 9))) + "#" * k
    rows = []
    for i in range(120):
        source = ("plain", "code", None)[i % 3]
        k = int(source == "code" and rng.random() < 0.9)
        rows.append((i, " ".join(word(k) for _ in range(80)), "en", source))
    rows += [(1000, " ".join(word(2) for _ in range(80)), "en", "plain"), (1001, None, None, None), (1002, None, "en", "plain")]
    got = {r.doc_id: r.kept for r in quality.judged(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert all(got[i] for i in range(120)) and not got[1000] and not got[1001] and not got[1002]
    limits = {(r["g"]): 1 for r in quality.thresholds(quality.sketches(quality.measured(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")))).selectExpr("concat_ws('/', lang, source) g").collect()}
    assert limits == {"en/plain": 1, "en/code": 1, "en": 1}


def fences_by_hand(rows):
    """Fences of every group, straight from the definition."""
    import math
    from collections import defaultdict

    def ratios(text):
        n, chars, symbols, later, repeats, failed = brute(text)
        lines = sum(bool(WORD.search(x)) for x in (text or "").split("\n"))
        return failed, {"m_symbols": 1000 * symbols // chars if chars else 0, "m_dup_lines": 1000 * later // lines if lines else 0, "m_repeats": 1000 * repeats // n if n else 0, "m_length": 10 * chars // n if n else 0}

    def spread(weights, metric):
        total, run, found = sum(weights.values()), 0, {}
        for b in sorted(weights):
            run += weights[b]
            for p in (0.25, 0.75):
                if p not in found and run >= total * p - 1e-9:
                    found[p] = 2 * quality.GAMMA ** (b - 1) / (1 + quality.GAMMA) if b else 0.0
        return found[0.75] + quality.SPREADS * max(found[0.75] - found[0.25], quality.LEAST_SPREAD[metric])

    own, of_lang, of_all = defaultdict(Counter), defaultdict(Counter), defaultdict(Counter)
    for _, text, lang, source in rows:
        failed, m = ratios(text)
        if failed:
            continue
        for k, v in m.items():
            b = math.ceil(math.log(v) / math.log(quality.GAMMA)) + 1 if v else 0
            own[lang, source, k][b] += 1
            of_lang[lang, k][b] += 1
            of_all[k][b] += 1

    def shrunk(mine, wider):
        out = Counter({b: float(n) for b, n in mine.items()})
        for b, n in wider.items():
            out[b] += n * quality.PRIOR / sum(wider.values())
        return out

    limits = {}
    for (lang, source, k), bins in own.items():
        around = [spread(shrunk(bins, of_lang[lang, k]), k), spread(shrunk(of_lang[lang, k], of_all[k]), k)]
        limits[lang, source, k] = min(around + ([spread(of_all[k], k)] if k in quality.ANY_LANGUAGE else []))
    kept = {}
    for i, text, lang, source in rows:
        failed, m = ratios(text)
        kept[i] = not failed and all(v <= limits[lang, source, k] for k, v in m.items())
    return limits, kept


def test_verdicts_on_the_given_documents_against_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang", "source")
    limits, kept = fences_by_hand([tuple(r) for r in docs.collect()])
    got = quality.judged(docs).select("doc_id", "lang", "source", "kept", "fences").collect()
    assert {r.doc_id: r.kept for r in got} == kept
    for r in got:
        for m in quality.METRICS:
            if (r.lang, r.source, m) in limits:
                assert r.fences[m] == pytest.approx(limits[r.lang, r.source, m])
    assert len({round(limits[k], 6) for k in limits if k[2] == "m_length"}) > 4  # the other ratios are 0 in over three quarters of every group here


def test_sketches_merge_in_any_order(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text", "lang", "source")
    marked = quality.measured(docs)
    whole = quality.sketches(marked)
    halves = [quality.sketches(marked.where(f"doc_id % 2 = {k}")) for k in (1, 0)]
    added = halves[0].unionByName(halves[1]).groupBy("lang", "source", "metric", "bin").agg({"n": "sum"}).withColumnRenamed("sum(n)", "n")
    assert whole.exceptAll(added).count() == added.exceptAll(whole).count() == 0


def test_defined_cases(spark):
    empty = spark.createDataFrame([], "doc_id long, text string, lang string, source string")
    assert quality.judged(empty).count() == 0 and quality.accepted(empty).columns == empty.columns
    with pytest.raises(ValueError):
        quality.judged(spark.createDataFrame([(1, "a", "en", "s", 1)], "doc_id long, text string, lang string, source string, kept int"))


def test_quantiles_decide_and_junk_does_not_lift_its_own_fence(spark, monkeypatch):
    monkeypatch.setattr(quality, "PRIOR", 5)
    rng = random.Random(3)
    text = lambda n, end="": " ".join("".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(n)) + end for _ in range(100))
    rows = [(i, text(5), "en", f"s{i % 4}") for i in range(160)] + [(1000 + i, text(9), "de", f"s{i % 4}") for i in range(160)]
    rows += [(2000 + i, text(5, "###" if i % 2 else ""), "en", "dump") for i in range(40)]
    once = text(5).split()
    rows += [(3000, text(9), "en", "s0"), (3001, " ".join(once[:80] + once[:20]), "en", "s0"), (3002, " ".join(once[:77] + once[:23]), "en", "s0")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    got = {r.doc_id: (r.kept, r.q) for r in quality.judged(df).collect()}
    assert all(got[i][0] for i in range(160)) and all(got[1000 + i][0] for i in range(160))
    assert [got[2000 + i][0] for i in range(40)] == [True, False] * 20
    assert got[3000][1].m_length < 120 and not got[3000][0]
    assert [got[i][1].m_repeats for i in (3001, 3002)] == [400, 460] and not got[3001][1].base_failed and not got[3001][0] and not got[3002][0]
