import pytest

import corpus_pipeline
from edgemine.llm import near_dup, pieces, quality, secrets
from edgemine.session import table

SF = "/root/testdata/sf0.001"


def test_stages_in_order(spark):
    docs = table(spark, SF, "documents")
    columns = docs.columns
    rows = {r.doc_id: r.text for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = docs.count()
        docs = stage(spark, docs, SF)
        assert docs.columns == columns
        after = docs.count()
        assert after <= before or name == "mix"
        docs = docs.cache()
    out = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    spm = pytest.importorskip("sentencepiece").SentencePieceProcessor(model_file=pieces.MODEL)
    got = out.collect()
    assert got and all(r.ids == spm.encode(r.text) and len(r.ids) == r.n_tokens for r in got[:50])
    assert all(r.text == rows[r.doc_id] or secrets.MASK in r.text for r in got)


def test_near_dedup_keeps_one_of_each_group(spark):
    docs = table(spark, SF, "documents")
    kept = quality.accepted(docs)
    left = near_dup.deduplicated(kept)
    marks = near_dup.near_duplicates(kept).collect()
    assert sorted(r.doc_id for r in left.collect()) == sorted({r.component_id for r in marks})


def test_defined_cases_of_every_stage(spark):
    """Nulls, empty and very long texts, ties, repeated rows, an empty table and extra columns, whichever way rows are dealt."""
    docs = table(spark, SF, "documents")
    good = [tuple(r) for r in docs.where("length(text) > 500").orderBy("doc_id").limit(30).collect()]
    rows = [(*r, "x") for r in good] + [(*good[0], "y"), (*good[0], "x"), (None, *good[1][1:], "x"), (good[2][0], *good[3][1:], "x")]
    rows += [(None, None, None, None, None, None), (900, "", "en", "s", 0, "x"), (901, None, "en", None, None, "x"), (902, "long words " * 40000 + "end", None, "s", None, "x")]
    schema = ", ".join(f"{c} {t}" for c, t in docs.dtypes) + ", extra string"
    results = []
    for parts in (1, 5):
        now = spark.createDataFrame(rows, schema).repartition(parts)
        counts = []
        for name, stage in corpus_pipeline.STAGES[:-1]:
            now = stage(spark, now, SF)
            assert now.columns == [*docs.columns, "extra"], name
            now = now.cache()
            counts.append(sorted(map(str, now.collect())))
        results.append((counts, sorted(map(str, corpus_pipeline.STAGES[-1][1](spark, now, SF).collect()))))
    assert results[0] == results[1]
    empty = spark.createDataFrame([], ", ".join(f"{c} {t}" for c, t in docs.dtypes))
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, SF).count() == 0, name
