"""Every named query of the library with its oracle."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from slicetext.plans import choices, experiments, streams, surface

QUERIES = {**experiments.QUERIES, **choices.QUERIES, **surface.QUERIES, **streams.QUERIES}
ORACLES = {**experiments.ORACLES, **choices.ORACLES, **surface.ORACLES, **streams.ORACLES}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A thousand words that are there and a thousand that aren't, in one-level compressed slices."""
    return QUERIES["single_search"](spark, sf_dir)
