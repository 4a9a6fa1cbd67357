import importlib

import pyarrow as pa
import pytest

from slicetext.llm import common, langid, line_crf, packing
from tests.llm.test_simhash_groups import roots


@pytest.fixture(scope="module")
def pipeline():
    return importlib.import_module("corpus_pipeline")


def test_stages_against_brute_force(spark, mid, pipeline, tmp_path):
    """Each stage on what its predecessor kept, held against the models and definitions in plain Python."""
    docs = spark.read.parquet(f"{mid}/documents.parquet")
    kept = []
    for i, (_, stage) in enumerate(pipeline.STAGES):
        stage(spark, docs, mid).write.parquet(str(tmp_path / str(i)))
        kept.append((docs, spark.read.parquet(str(tmp_path / str(i)))))
        docs = kept[-1][1]
    for before, after in kept[:3]:
        assert after.columns == before.columns and 0 < after.count() <= before.count()

    before, after = kept[0]
    texts = {r["doc_id"]: r["text"] for r in before.collect()}
    model = line_crf.fit(before, spark.read.parquet(f"{mid}/labels.parquet"))
    assert {r["doc_id"] for r in after.collect()} == {d for d, s in zip(texts, model.scores(list(texts.values()))) if s >= line_crf.THRESHOLD}

    before, after = kept[1]
    texts = {r["doc_id"]: r["text"] for r in before.collect()}
    langs, scores = langid.fit(before).predict(list(texts.values()))
    assert {r["doc_id"] for r in after.collect()} == {d for d, lang, s in zip(texts, langs, scores) if lang != "und" and s >= 0.5}

    before, after = kept[2]
    want = roots({r["doc_id"]: r["text"] for r in before.collect()})
    stays, gone = {r["doc_id"] for r in after.collect()}, set(want) - set(want.values())
    assert set(want.values()) <= stays and len(gone - stays) >= 0.9 * len(gone) > 0

    before, after = kept[3]
    lengths = {r["doc_id"]: r["n"] for r in after.groupBy("doc_id").sum("length").toDF("doc_id", "n").collect()}
    own = packing.words(packing.vocabulary_path())
    assert lengths == {r["doc_id"]: len(own.packed(r["text"])) // 4 + 1 for r in before.collect()}
    assert after.groupBy("sequence_id").sum("length").where("`sum(length)` > 2048").count() == 0


def test_run_and_odd_documents(spark, small, pipeline, odd, none):
    assert pipeline.run(spark, small).count() > 0
    for docs in (odd, none):
        for _, stage in pipeline.STAGES:
            assert stage(spark, docs, small).count() >= 0
    assert pipeline.ORACLE_SQL is None


def test_workers_get_small_batches(spark, small, pipeline):
    """Every stage holds what goes to a Python worker at once to a few rows, and leaves a smaller setting alone."""
    docs, before = spark.read.parquet(f"{small}/documents.parquet"), spark.conf.get(common.BATCH_SETTING)
    rows = spark.range(0, 5000, 1, 1)
    sizes = lambda batches: (pa.RecordBatch.from_arrays([pa.array([b.num_rows])], ["n"]) for b in batches)

    def seen():
        found = [r["n"] for r in rows.mapInArrow(sizes, "n long").collect()]
        return max(found) if sum(found) == 5000 else None

    try:
        for _, stage in pipeline.STAGES:
            spark.conf.set(common.BATCH_SETTING, "10000")
            stage(spark, docs.limit(3), small)
            assert seen() == common.BATCH
        for own, most in (("0", common.BATCH), ("100", 100)):
            spark.conf.set(common.BATCH_SETTING, own)
            common.small_batches(spark)
            assert seen() == most
    finally:
        spark.conf.set(common.BATCH_SETTING, before)


def test_freed_memory_is_given_back(spark, small, monkeypatch):
    """A task ends by giving back what it freed, and training leaves no automaton on the driver."""
    given = []
    monkeypatch.setattr(common, "give_back", lambda: given.append(1))
    assert list(common.freed(lambda batches: (2 * x for x in batches))(iter([1, 2]))) == [2, 4] and given
    langid.fit(spark.read.parquet(f"{small}/documents.parquet"))
    assert langid.automaton.cache_info().currsize == 0
