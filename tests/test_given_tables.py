"""Queries of the model read the given documents, and the published example keeps its figures."""

import pytest

import __spark_entry__ as entry
from slicetext.plans import choices
from slicetext.plans.archive import Archive

NAMES = "approximate_formulas choose_design extrapolate_huge frontier_large frontier_small preallocation predict_small published_points tuning_sensitivity worked_example".split()


@pytest.mark.parametrize("name", NAMES)
def test_reads_documents(spark, tmp_path, name):
    with pytest.raises(Exception, match="documents"):
        entry.queries()[name](spark, str(tmp_path)).collect()


def test_example_with_published_figures(spark):
    units = spark.createDataFrame([(1145, ["base", "other"])], "unit_id long, vocab array<string>")
    found = sorted(map(tuple, choices.example(spark, units, "base").collect()))
    assert found == [("double", 30, 3, 1145), ("single", 30, None, 1145)]


def test_grown_collection_keeps_its_ratios(spark, small):
    n = Archive.of(spark, small).size
    assert choices.HUGE // n["text_bytes"] * n["text_bytes"] > 0.99 * choices.HUGE
    assert {r["design_id"] for r in entry.queries()["extrapolate_huge"](spark, small).collect()} == {0, 1, 2}
