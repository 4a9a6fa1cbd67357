"""The model against published figures, anchors and sums."""

import pytest
from pyspark.sql import functions as F

from slicetext.operators import baselines
from slicetext.plans import choices, cost
from slicetext.plans.design import DOUBLE, EXACT, ROWS, SINGLE, SLICES, Design


def predicted(spark, rows, values=cost.SMALL):
    return {r["design_id"]: r for r in choices.predicted(spark, rows, values).collect()}


def test_anchors(spark):
    """Settings of the experiment: false drops, space, reads, insertions."""
    rows = [
        {"method": SINGLE, "slots": 32_000}, {"method": SINGLE, "slots": 64_000}, {"method": DOUBLE, "slots": 1000, "code_bits": 8, "record_bucket": 36}, {"method": DOUBLE, "slots": 2000, "code_bits": 8, "record_bucket": 24},
        {"method": EXACT, "slots": 1000, "code_bits": 8, "record_bucket": 76}, {"method": EXACT, "slots": 2000, "code_bits": 8, "record_bucket": 40}, {"method": ROWS, "width": 956, "pointer": 3}, {"method": SLICES, "width": 956, "pointer": 3},
    ]
    want = [
        (0.00181, 39.5, 3.245, 1.458, 29.04, 6.50, 246.2), (0.00091, 44.9, 3.122, 1.236, 26.42, 3.76, 239.1), (0.00023, 39.1, 4.471, 2.770, 25.89, 3.40, 317.3), (0.00011, 39.5, 4.309, 2.376, 25.42, 2.69, 307.9),
        (0, 40.9, 5.275, 2.407, 26.07, 2.41, 364.0), (0, 41.1, 5.302, 2.361, 26.10, 2.36, 365.5), (0.00036, 12.0, 346.8, 326.0, 368.6, 327.0, 2), (0.00036, 12.0, 33.22, 12.44, 55.02, 13.45, 479),
    ]
    got = predicted(spark, rows)
    for i, w in enumerate(want):
        for name, value, slack in zip(("false_drop", "space_pct", "index_hit", "index_miss", "total_hit", "total_miss", "insert"), w, (1e-5, 0.06, 6e-3, 6e-3, 6e-3, 6e-3, 0.06)):
            assert got[i][name] == pytest.approx(value, abs=slack if value < 100 else 0.1), (i, name)
    assert got[7]["insert_all"] == 956


def test_published_small_base(spark):
    got = predicted(spark, choices.POINTS)
    assert got[0]["total_hit"] == pytest.approx(55, abs=0.5) and got[0]["space_pct"] == pytest.approx(12, abs=0.5)
    assert got[3]["total_hit"] < 27 < got[2]["total_hit"] and got[2]["space_pct"] < 22 < got[3]["space_pct"]
    assert got[4]["total_hit"] == pytest.approx(24, abs=0.5) and got[5]["total_hit"] == pytest.approx(25, abs=0.5)
    assert got[0]["mean_units"] == pytest.approx(20.795, abs=0.1)


def test_published_large_base(spark):
    best = {r["method"]: r["total_hit"] for r in cost.choose(choices.predicted(spark, choices.LARGE_SWEEP, cost.LARGE), 20.0).collect()}
    assert best[SLICES] - best[EXACT] == pytest.approx(100, abs=30)
    assert best[SLICES] > best[SINGLE] > best[DOUBLE]


def test_binomial_sums(spark):
    frame = spark.createDataFrame([(7765, 32_000), (7765, 1000), (100, 1), (50, 7), (0, 5), (2_000_000, 1000)], "v long, s long")
    for r in frame.select("v", "s", cost.binomial_terms(F.col("v"), F.col("s")).alias("t")).collect():
        assert sum(t["p"] for t in r["t"]) == pytest.approx(1, abs=1e-9)
        assert sum(t["w"] * t["p"] for t in r["t"]) == pytest.approx(r["v"] / r["s"], rel=1e-8)


def test_false_drop_is_below_its_ratio(spark):
    got = cost.approximations(cost.designs(spark, choices.APPROXIMATED).crossJoin(cost.collection(spark, cost.SMALL))).collect()
    assert all(0 <= r["false_drop"] <= r["false_drop_ratio"] for r in got)
    assert all(r["chain_poisson"] == pytest.approx(r["chain"], rel=0.01) for r in got)


def test_frontier_is_undominated(spark):
    rows = cost.frontier(choices.predicted(spark, choices.SMALL_SWEEP, cost.SMALL)).collect()
    by = {}
    for r in sorted(rows, key=lambda r: (r["method"], r["space_pages"])):
        assert r["total_hit"] < by.get(r["method"], float("inf"))
        by[r["method"]] = r["total_hit"]


def test_codes_of_no_bits_collapse(spark):
    got = predicted(spark, [{"method": SINGLE, "slots": 4000}, {"method": DOUBLE, "slots": 4000, "code_bits": 0, "record_bucket": 24}])
    assert got[1]["chain"] == pytest.approx(got[0]["chain"]) and got[1]["false_drop"] == pytest.approx(got[0]["false_drop"])


def test_design_helpers(spark):
    d = Design(width=956)
    assert d.optimal_m(58) == pytest.approx(11.42, abs=0.01) and d.with_optimal_m(58).m == 11
    assert Design(inline_word=8).record_bits(True) > Design().record_bits(True)
    assert Design(posting_bucket=66, pointer=3).bucket_capacity == 21
    assert baselines.tree_levels(100_000) == 3
    fits = spark.createDataFrame([(25_413_332, 3), (2_472_500, 3), (25_413_332, 4)], "b long, p long").select(cost.pointer_fits(F.col("b"), F.col("p")).alias("x"))
    assert [r["x"] for r in fits.collect()] == [False, True, True]
