"""Queries cover whole tables and query sets, and their frames work without the operators' subpackage."""

import os
import shutil
import subprocess
import sys

from pyspark.sql import functions as F

import __spark_entry__ as entry
from slicetext.functions import text
from slicetext.plans.archive import Archive


def test_repeated_words_of_all_blocks(spark, small):
    found = entry.queries()["repeated_words_map"](spark, small).collect()
    archive = Archive.of(spark, small)
    want = {(r["unit_id"], w, r["words"].count(w)) for r in archive.units.select("unit_id", "words", "vocab").collect() for w in r["vocab"] if r["words"].count(w) >= 3}
    assert {tuple(r) for r in found} == want and len(found) == len(want)
    assert any(r["unit_id"] % text.BLOCKS for r in found)


def test_rows_are_asked_all_words(spark, small):
    found = {r["query_id"]: r for r in entry.queries()["row_sig_candidates"](spark, small).collect()}
    slices = {r["query_id"]: r for r in entry.queries()["slice_search"](spark, small).collect()}
    assert len(found) == 2000 and found == slices


def test_addresses_of_the_whole_file(spark, small):
    placed = text.text_file(Archive.of(spark, small).split)
    total = placed.agg(F.sum("byte_len")).first()[0]
    found = entry.queries()["range_join_bytes"](spark, small).collect()
    assert sorted(r["byte"] for r in found) == list(range(0, total, 997)) and total > 100_000


def test_pairs_without_an_answer_stay(spark, small):
    for name in ("boolean_and", "boolean_or", "boolean_not"):
        assert entry.queries()[name](spark, small).count() == 500


def test_works_without_the_operators(tmp_path):
    """With the subpackage, its tests and (or not) the pipeline module gone, the library's queries are all there."""
    root = os.path.dirname(os.path.abspath(entry.__file__))
    left = {n for n in entry.queries() if not n.startswith("op") and n != "pipeline"}
    code = "import __spark_entry__ as e; print(*sorted(e.queries())); print(len(e.oracle_sql()))"
    for i, gone in enumerate((["slicetext/llm", "tests/llm"], ["slicetext/llm", "tests/llm", "corpus_pipeline.py"])):
        copy = tmp_path / str(i)
        shutil.copytree(root, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", ".pytest_cache"))
        for part in gone:
            path = copy / part
            (shutil.rmtree if path.is_dir() else os.unlink)(path)
        said = subprocess.run([sys.executable, "-c", code], cwd=copy, env=os.environ | {"PYTHONPATH": str(copy)}, capture_output=True, text=True, timeout=120)
        assert said.returncode == 0, said.stderr
        assert set(said.stdout.splitlines()[0].split()) == left


def test_sketches_are_near_the_exact_numbers(spark, small):
    r = entry.queries()["sketches"](spark, small).first()
    for c in ("vocabulary_rough", "vocabulary_hll", "vocabulary_theta"):
        assert abs(r[c] - r["vocabulary"]) <= 0.06 * r["vocabulary"]
    units = Archive.of(spark, small).units
    rough, exact = text.describe_roughly(units).first(), text.describe(units).first()
    assert rough["pairs"] == exact["pairs"] and abs(rough["vocabulary"] - exact["vocabulary"]) <= 0.03 * exact["vocabulary"]


def test_common_words_are_told(spark):
    from slicetext.api import TextArchive

    docs = spark.createDataFrame([(1, "the cat the dog the end"), (2, "the bird")], "doc_id long, text string")
    index = TextArchive(spark, stops=1).add(docs).index("single")
    assert index.is_common("The") and not index.is_common("cat")
    assert index.search("the", verify=True).count() == 0 and index.search("cat", verify=True).count() == 1


def test_too_many_blocks_are_an_error(spark, monkeypatch):
    import pytest

    docs = spark.createDataFrame([(1, ["a"] * 40)], "doc_id long, words array<string>")
    assert text.blocks_by_words(docs, 10).count() == 4
    monkeypatch.setattr(text, "BLOCKS", 3)
    with pytest.raises(Exception, match="more than 3 blocks"):
        text.blocks_by_words(docs, 10).collect()


def test_documents_sent_again_and_events_after_commits(spark, tmp_path):
    from slicetext.streaming import ingest

    schema = "doc_id long, ts timestamp"
    rows = [(1, "2024-01-01 00:00:00"), (1, "2024-01-01 00:05:00"), (2, "2024-01-01 00:06:00")]
    spark.createDataFrame(rows, "doc_id long, t string").selectExpr("doc_id", "CAST(t AS timestamp) AS ts").coalesce(1).write.parquet(str(tmp_path / "in"))
    seen = []
    stream = ingest.resent(spark.readStream.schema(schema).parquet(str(tmp_path / "in")))
    stream.writeStream.foreachBatch(lambda df, _: seen.extend(r["doc_id"] for r in df.collect())).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    assert sorted(seen) == [1, 2]
    events = spark.createDataFrame([("2024-01-01 00:00:30",), ("2024-01-01 00:20:00",)], "t string").selectExpr("CAST(t AS timestamp) AS ts")
    commits = spark.createDataFrame([(0, "2024-01-01 00:00:00")], "generation long, t string").selectExpr("generation", "CAST(t AS timestamp) AS committed_at")
    assert ingest.inside_commits(events, commits).count() == 1
