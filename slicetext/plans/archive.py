"""A collection ready for indexing: its units, stop list and query sets."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slicetext.functions import text
from slicetext.functions.held import hold
from slicetext.operators import workload


class Archive:
    """Units of one table of texts. Nothing runs until a frame is used but the stop list.

    An experiment reads the units several times (sizes, queries, every level of an
    index), so they are made once and held.
    """

    def __init__(self, tokens: DataFrame, width: int | None = text.BLOCK_WORDS, stops: int = text.STOP_WORDS):
        self.tokens, self.width, self.n_stops = tokens, width, stops

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str, table: str = "documents", key: str = "doc_id", column: str = "text", **options) -> Archive:
        docs = spark.read.parquet(f"{sf_dir}/{table}.parquet").select(key, column)
        return cls(text.tokenize(text.spread(docs), column, key), **options)

    @cached_property
    def stops(self) -> list[str]:
        return text.stop_list(self.tokens, self.n_stops)

    @cached_property
    def split(self) -> DataFrame:
        return text.blocks_by_words(self.tokens, self.width) if self.width else text.whole(self.tokens)

    @cached_property
    def units(self) -> DataFrame:
        """Units with their vocabulary."""
        return hold(text.unit_vocab(self.split, self.stops))

    @cached_property
    def size(self) -> dict:
        """N, pairs, V and L as numbers: one row."""
        row = text.describe(self.units).first()
        return {"n_units": row["n_units"], "pairs": row["pairs"], "vocabulary": row["vocabulary"], "mean_bytes": row["mean_bytes"], "text_bytes": row["text_bytes"]}

    @cached_property
    def words(self) -> DataFrame:
        return workload.vocabulary(self.units)

    @cached_property
    def hits(self) -> DataFrame:
        """A thousand words of the archive, as a local table."""
        return self._local(workload.hits(self.words))

    def misses(self, other: DataFrame) -> DataFrame:
        """A thousand words of other tokens that no document has (common words included), as a local table."""
        return self._local(workload.misses(other.select(F.explode("words").alias("word")), self.tokens.select(F.explode(F.array_distinct("words")).alias("word"))))

    def _local(self, queries: DataFrame) -> DataFrame:
        return queries.sparkSession.createDataFrame(queries.collect(), queries.schema)  # of a stated, fixed number of rows
