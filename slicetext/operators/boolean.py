"""Boolean queries over candidate sets of units."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pairs_of(queries: DataFrame) -> DataFrame:
    """``(pair_id, one, other)``: queries taken two by two, in order."""
    half = F.floor(F.col("query_id") / 2).alias("pair_id")
    return queries.groupBy(half).agg(F.max(F.when(F.col("query_id") % 2 == 0, F.col("query_id"))).alias("one"), F.max(F.when(F.col("query_id") % 2 == 1, F.col("query_id"))).alias("other")).where("one IS NOT NULL AND other IS NOT NULL")


def combine(answers: DataFrame, pairs: DataFrame, how: str) -> DataFrame:
    """``(pair_id, unit_id)`` for ``one how other``: "and", "or", "not" (one and not the other).

    One aggregation over the tagged answers of both words; no unit list is gathered.
    """
    sides = pairs.select("pair_id", F.explode(F.array(F.struct(F.col("one").alias("query_id"), F.lit(1).alias("side")), F.struct(F.col("other").alias("query_id"), F.lit(2).alias("side")))).alias("x")).select("pair_id", "x.*")
    tagged = answers.join(F.broadcast(sides), "query_id").groupBy("pair_id", "unit_id").agg(F.bit_or("side").alias("held"))
    test = {"and": "held = 3", "or": "held > 0", "not": "held = 1"}[how]
    return tagged.where(test).select("pair_id", "unit_id")
