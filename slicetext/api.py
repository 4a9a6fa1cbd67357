"""The library in a few calls: build an index of any method, search it from Python or SQL.

>>> archive = TextArchive(spark).add(docs)            # (doc_id, text)
>>> index = archive.index("double", Design(slots=2000))
>>> index.search("word").show()                       # candidates
>>> index.search("word", verify=True).show()          # units that hold it
>>> index.register("words"); spark.sql("SELECT * FROM words('word')")
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from slicetext.functions import hashing, text
from slicetext.operators import baselines, postings, signatures
from slicetext.plans.archive import Archive
from slicetext.plans.design import CODED, DOUBLE, EXACT, ROWS, SINGLE, SLICES, Design


def method_of(orientation: str, compressed: bool, m: int, codes: bool = False, exact: bool = False) -> str:
    """The method in a cell of the framework: orientation and compression of one abstract bit matrix.

    Compressed storage takes one bit a word, since more only cost false drops for space.
    """
    if orientation not in ("row", "column"):
        raise ValueError("orientation is 'row' or 'column'")
    if compressed and m != 1:
        raise ValueError("compressed storage takes one bit a word")
    if not compressed:
        return ROWS if orientation == "row" else SLICES
    if orientation == "row":
        return CODED
    return EXACT if exact else DOUBLE if codes else SINGLE


class Index:
    """A method over units, with its tables by name."""

    def __init__(self, method: str, design: Design, units: DataFrame, places: Callable | None = None, common: frozenset[str] = frozenset()):
        self.method, self.design, self.places, self.common = method, design, places, common
        if method == ROWS:
            self.units = units
            self.tables = {"rows": signatures.row_signatures(units, design, places)}
        elif method == CODED:
            self.units = units
            self.tables = {"rows": signatures.coded_rows(units, design)}
        elif method == SLICES:
            self.units = signatures.numbered(units)
            self.tables = {"slices": signatures.slices(self.units, design, places), "pointers": self.units.select("seq", "unit_id")}
        elif method == SINGLE:
            self.units = units
            self.tables = {"postings": postings.buckets(postings.single_pairs(units, design), ["slot"], design.bucket_capacity)}
        elif method == DOUBLE:
            self.units = units
            pairs = postings.double_pairs(units, design)
            self.tables = {"postings": postings.buckets(pairs, ["slot", "code"], design.bucket_capacity), "intermediate": postings.records(pairs, design)}
        elif method == EXACT:
            self.units = units
            recs = postings.word_records(units, design)
            self.tables = {"intermediate": recs, "postings": postings.exact_buckets(units, recs, design)}
        else:
            raise ValueError(f"no method {method}")

    def search_many(self, queries: DataFrame, verify: bool = False) -> DataFrame:
        """``(query_id, unit_id)`` for ``queries(query_id, word)``: candidates, or after reading the text only true ones."""
        t, d = self.tables, self.design
        if self.method == ROWS:
            found = signatures.row_search(t["rows"], queries, d, self.places)
        elif self.method == CODED:
            found = signatures.coded_search(t["rows"], queries, d)
        elif self.method == SLICES:
            found = signatures.slice_search(t["slices"], t["pointers"], queries, d, self.places)
        elif self.method == SINGLE:
            found = postings.single_search(t["postings"], queries, d)
        elif self.method == DOUBLE:
            found = postings.double_search(t["postings"], queries, d)
        else:
            return postings.exact_search(t["postings"], t["intermediate"], self.units, queries, d)
        return found.join(baselines.scan(self.units, queries), ["query_id", "unit_id"], "left_semi") if verify else found

    def is_common(self, word: str) -> bool:
        """Whether a word is on the stop list, so that no answer to it says anything."""
        return word.lower() in self.common

    def search(self, word: str, verify: bool = False) -> DataFrame:
        """``(unit_id)`` for one word, lower-cased; common words aren't indexed (:meth:`is_common`)."""
        asked = self.units.sparkSession.createDataFrame([(0, word.lower())], "query_id long, word string")
        return self.search_many(asked, verify).select("unit_id")

    def register(self, name: str = "word_search") -> None:
        """A SQL table function ``name(word)`` of candidates, for the posting methods with slots (and codes)."""
        if self.method not in (SINGLE, DOUBLE):
            raise ValueError("only methods with postings by slot are SQL functions")
        spark, view = self.units.sparkSession, f"{name}_postings"
        self.tables["postings"].createOrReplaceTempView(view)
        digits = lambda at: f"CAST(conv(substring(md5(lower(w)), {at}, 8), 16, 10) AS BIGINT)"
        same = f"slot = pmod({digits(1)}, {self.design.slots})" + (f" AND code = pmod({digits(9)}, {1 << self.design.code_bits})" if self.method == DOUBLE else "")
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(w STRING) RETURNS TABLE (unit_id BIGINT) RETURN SELECT explode(ptrs) AS unit_id FROM {view} WHERE {same}")


class TextArchive:
    """Documents added in any number of frames, cut into units when an index is made."""

    def __init__(self, spark: SparkSession, width: int | None = text.BLOCK_WORDS, stops: int = text.STOP_WORDS):
        self.spark, self.width, self.n_stops = spark, width, stops
        self.docs: DataFrame | None = None

    def add(self, docs: DataFrame, key: str = "doc_id", column: str = "text") -> TextArchive:
        more = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(column).alias("text"))
        self.docs = more if self.docs is None else self.docs.unionByName(more)
        return self

    def archive(self) -> Archive:
        if self.docs is None:
            raise ValueError("nothing was added")
        return Archive(text.tokenize(self.docs), width=self.width, stops=self.n_stops)

    def index(self, method: str, design: Design | None = None, places: Callable | None = None) -> Index:
        archive = self.archive()
        return Index(method, design or Design(code_bits=0 if method == SINGLE else 8), archive.units, places, frozenset(archive.stops))


@udtf(returnType="seq: bigint")
class BitmapUnits:
    """SQL table function: the sequence numbers of a segment's bitmap (``spark.udtf.register("bitmap_units", BitmapUnits)``)."""

    def eval(self, bits: bytes, segment: int):
        for i, byte in enumerate(bits or b""):
            for bit in range(8):
                if byte >> bit & 1:
                    yield ((segment - 1) * 32_768 + i * 8 + bit + 1,)


__all__ = ["BitmapUnits", "Design", "Index", "TextArchive", "hashing", "method_of"]
