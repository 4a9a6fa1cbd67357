"""Collections from files: one shape, ``(doc_id, text)``, whatever they are stored as."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "doc_id long, text string"


def parquet(spark: SparkSession, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    return spark.read.parquet(path).select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))


def json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).json(path)


def csv(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).csv(path, header=True, multiLine=True, escape='"')


def text_files(spark: SparkSession, path: str) -> DataFrame:
    """One document a file, named by a hash of its path."""
    return spark.read.text(path, wholetext=True).select(F.xxhash64(F.input_file_name()).alias("doc_id"), F.col("value").alias("text"))


def arriving(spark: SparkSession, folder: str, glob: str = "*.parquet", per_batch: int = 1) -> DataFrame:
    """A stream of document files."""
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", per_batch).option("pathGlobFilter", glob).parquet(folder)
