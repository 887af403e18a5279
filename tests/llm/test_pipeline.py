"""The pipeline's stages on the smallest tables, each against its own input."""

import os

import pytest

SF = "/root/testdata/sf0.001"


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables here")
def test_stages(spark):
    import corpus_pipeline
    from topictree.session import written

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, sizes = docs.columns, [docs.count()]
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "exact_dedup", "near_dedup", "decontamination", "packing"]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = written(stage(spark, docs, SF), f"test-{name}")
        assert out.columns == columns
        assert out.join(docs, "doc_id", "left_anti").count() == 0
        sizes.append(out.count())
        docs = out
    assert sizes[0] > sizes[1] > sizes[2] and sizes[2] >= sizes[3] >= sizes[4] > 0
    import re

    texts = [re.sub(r"[\x20\x09-\x0D]+", " ", r.text) for r in docs.collect()]
    assert len(set(texts)) == len(texts)
    for item in spark.read.parquet(f"{SF}/benchmark.parquet").collect():
        assert not any(re.sub(r"\s+", " ", item.text) in t for t in texts)
    packed = corpus_pipeline.pack(spark, docs, SF)
    assert packed.select("doc_id").distinct().count() == docs.count()


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables here")
def test_stages_on_odd_tables(spark):
    """Nulls, empty and repeated rows, several texts of one doc_id, a long text, clashing names, no rows at all."""
    import random

    import corpus_pipeline

    g = random.Random(2)
    prose = lambda n: " ".join(g.choice(["river", "winter", "small", "garden", "stone", "of", "the", "and", "walks"]) + g.choice(["", "s", "ed"]) for _ in range(n)) + "."
    item = spark.read.parquet(f"{SF}/benchmark.parquet").orderBy("item_id").first().text
    kept = prose(80)
    rows = [(1, None), (2, ""), (3, kept), (4, kept), (4, kept), (5, prose(60)), (5, prose(70)), (6, prose(3000)), (None, prose(50)), (None, None), (7, prose(30) + " " + item + " " + prose(30)), (2**53 + 1, prose(40))]
    kind = "doc_id bigint, text string, lang string, source string, n_chars bigint, file string, `row` bigint, digest string, void boolean, th bigint, c0 string, `a.b` int"
    docs = spark.createDataFrame([(i, t, "en", "s", 1, "f", 2, "d", True, 3, "c", 4) for i, t in rows], kind)
    texts = lambda d: sorted((str(r.doc_id), r.text or "") for r in d.select("doc_id", "text").collect())
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns and stage(spark, docs.where("false"), SF).count() == 0, name
        got = texts(out)
        assert set(got) <= set(texts(docs)) and (str(2**53 + 1), rows[-1][1]) in got, name
        if name == "exact_dedup":
            assert len(got) == len({t for _, t in texts(docs)}) and ("3", kept) in got and ("4", kept) not in got
        if name == "near_dedup":
            assert ("4", kept) not in got and sum(i == "5" for i, _ in got) == 2 and sum(i == "None" for i, _ in got) == 2
        if name == "decontamination":
            assert {x for x in texts(docs) if x not in got} == {("7", rows[10][1])}
    packed = corpus_pipeline.pack(spark, docs, SF)
    assert packed.where("start = 0").count() == len(rows) and corpus_pipeline.pack(spark, docs.where("false"), SF).count() == 0
