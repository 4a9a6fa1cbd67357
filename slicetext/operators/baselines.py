"""What the indexes are compared with: scanning, and inverted files with stored words."""

from __future__ import annotations

from math import ceil, log

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def scan(units: DataFrame, queries: DataFrame) -> DataFrame:
    """``(query_id, unit_id)``: units that hold the word, by reading all text. The truth for every index."""
    words = units.select("unit_id", F.explode("vocab").alias("word"))
    return words.join(F.broadcast(queries.select("query_id", "word")), "word").select("query_id", "unit_id")


def inverted(units: DataFrame) -> DataFrame:
    """``(word, df, ptrs)``: an inverted file; the list of a word is one value, as the stored words need it."""
    return units.select("unit_id", F.explode("vocab").alias("word")).groupBy("word").agg(F.count("*").alias("df"), F.sort_array(F.collect_list("unit_id")).alias("ptrs"))


def inverted_sizes(units: DataFrame, pointer: int = 4) -> DataFrame:
    """``(word, df, bytes)``: stored word with its length, a head pointer, and the list."""
    counts = units.select(F.explode("vocab").alias("word")).groupBy("word").agg(F.count("*").alias("df"))
    return counts.withColumn("bytes", F.octet_length("word") + 1 + pointer + pointer * F.col("df"))


def inverted_sorted(units: DataFrame, partitions: int | None = None) -> DataFrame:
    """The inverted file in word order: ranges of words per file, so a prefix prunes files and row groups."""
    made = inverted(units)
    return (made.repartitionByRange(partitions, "word") if partitions else made.repartitionByRange("word")).sortWithinPartitions("word")


def with_prefix(sorted_file: DataFrame, prefix: str) -> DataFrame:
    """Words with a prefix as a range of the order, which pushes down."""
    return sorted_file.where((F.col("word") >= prefix) & (F.col("word") < prefix[:-1] + chr(ord(prefix[-1]) + 1)))


def tree_levels(vocabulary: int, page: int = 1024, word: float = 8.0, pointer: int = 4) -> int:
    """Levels of a tree over the words (our own model): pages hold a word and a pointer an entry, 70 % full."""
    fanout = max(2.0, 0.7 * page / (word + pointer))
    return max(1, ceil(log(max(2, vocabulary)) / log(fanout)))
