"""Query sets: words of the archive, words that it lacks, weighted draws, Boolean pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

QUERIES = 1000


def vocabulary(units: DataFrame) -> DataFrame:
    return units.select(F.explode("vocab").alias("word")).distinct()


def hits(vocab_words: DataFrame, n: int = QUERIES) -> DataFrame:
    """``(query_id, word, kind)``: ``n`` words of the archive in the order of their hash."""
    chosen = vocab_words.select("word", F.md5("word").alias("o")).orderBy("o", "word").limit(n)
    return chosen.select((F.row_number().over(Window.orderBy("o", "word")) - 1).cast("long").alias("query_id"), "word", F.lit("hit").alias("kind"))  # n rows


def misses(other_words: DataFrame, archive_words: DataFrame, n: int = QUERIES) -> DataFrame:
    """``n`` words of other texts that the archive never has, numbered after the hits."""
    absent = other_words.select("word").distinct().join(archive_words.select("word"), "word", "left_anti")
    chosen = absent.select("word", F.md5("word").alias("o")).orderBy("o", "word").limit(n)
    return chosen.select((F.row_number().over(Window.orderBy("o", "word")) - 1 + QUERIES).cast("long").alias("query_id"), "word", F.lit("miss").alias("kind"))


def weighted(units: DataFrame, n: int = QUERIES) -> DataFrame:
    """Hits drawn by how many units hold them: the (word, unit) pairs of smallest hash."""
    pairs = units.select("unit_id", F.explode("vocab").alias("word")).select("word", F.md5(F.concat_ws(":", "word", F.col("unit_id").cast("string"))).alias("o"))
    chosen = pairs.orderBy("o", "word").limit(n)
    return chosen.select((F.row_number().over(Window.orderBy("o", "word")) - 1).cast("long").alias("query_id"), "word", F.lit("weighted").alias("kind"))


def resolve(candidates: DataFrame, actual: DataFrame) -> DataFrame:
    """``(query_id, unit_id, is_actual)``: candidates with whether the unit holds the word."""
    true = actual.select("query_id", "unit_id", F.lit(True).alias("is_actual"))
    return candidates.join(true, ["query_id", "unit_id"], "left").withColumn("is_actual", F.coalesce("is_actual", F.lit(False)))
