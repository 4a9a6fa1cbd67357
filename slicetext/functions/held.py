"""Frames kept while they are read several times."""

from __future__ import annotations

from pyspark.sql import DataFrame

#: The units in use: one archive's at a time.
_held: list[DataFrame] = []


def hold(units: DataFrame) -> DataFrame:
    """``units`` kept (in memory, else on disk) while they are the last ones asked for; lost parts are made again."""
    while _held:
        earlier = _held.pop()
        if earlier.sparkSession is units.sparkSession:
            earlier.unpersist()
    _held.append(units.persist())
    return units


def hold_too(frame: DataFrame) -> DataFrame:
    """``frame`` kept as long as the units that it was made from."""
    _held.append(frame.persist())
    return frame
