import re

import pytest

pipeline = pytest.importorskip("corpus_pipeline")


def test_stages_take_effect(spark):
    sf = "/root/testdata/sf0.001"
    docs = pipeline.table(spark, sf, "documents")
    assert [n for n, _ in pipeline.STAGES] == ["language_id", "near_duplicates", "secrets", "mixing", "byte_bpe"]
    at, before = docs, docs.count()
    token = re.compile('token = "[0-9a-f]{40}"')
    for name, stage in pipeline.STAGES[:-1]:
        at = pipeline.materialise(stage(spark, at, sf))
        assert at.columns == docs.columns
        if name == "near_duplicates":
            assert 0 < at.count() <= before
        if name == "secrets":
            assert not any(token.search(r[0] or "") for r in at.select("text").collect())
    last = pipeline.STAGES[-1][1](spark, at, sf)
    assert last.count() == at.count()


def test_stages_keep_odd_rows(spark):
    """Null, empty and long texts, null and repeated ids, a further column, and an empty table through every stage."""
    long = "word " * 20_000
    rows = [(1, "the cat sat on the mat and the dog ran", "en", "s", 38), (2, None, None, None, None), (3, "", "en", "s", 0), (4, "1234 !!", None, "t", 7), (5, long, None, None, len(long)),
            (6, "the cat sat on the mat and the dog ran", "en", "s", 38), (7, 'le chat token = "0b96a8c8d79c4a5085c919698889f59b72ab7bb6" noir', "fr", "t", 62), (None, "le chien noir et le chat blanc", "fr", "t", 30), (7, "une autre ligne de texte ici", "fr", None, 28)]
    docs = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, lang string, source string, n_chars long, tx_id string")
    stage = dict(pipeline.STAGES)
    known = stage["language_id"](spark, docs, "")
    assert known.columns == docs.columns
    assert sorted(r["doc_id"] or 0 for r in known.collect()) in ([0, 1, 5, 6, 7, 7], [0, 1, 6, 7, 7])
    once = stage["near_duplicates"](spark, docs, "")
    assert sorted(r["doc_id"] or 0 for r in once.collect()) == [0, 1, 2, 3, 4, 5, 7] and once.columns == docs.columns
    clean = {(r["doc_id"], r["lang"], r["source"]): r for r in stage["secrets"](spark, docs, "").collect()}
    assert len(clean) == 9 and clean[(7, "fr", "t")]["text"] == 'le chat token = "<SECRET>" noir' and clean[(7, "fr", "t")]["n_chars"] == 31 and clean[(2, None, None)]["text"] is None
    mixed = stage["mixing"](spark, docs, "")
    assert mixed.columns == docs.columns and mixed.count() > 0
    assert stage["byte_bpe"](spark, docs, "").count() == 9
    for name, f in pipeline.STAGES:
        assert f(spark, docs.limit(0), "").count() == 0


def test_run_leaves_one_table(spark):
    from nnscope.llm import common

    before = common.written()
    out = pipeline.run(spark, "/root/testdata/sf0.001")
    assert out.count() > 0 and len(common.written() - before) == 1
