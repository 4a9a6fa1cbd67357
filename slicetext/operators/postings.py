"""Methods that store compressed slices: chains of buckets of unit pointers.

`single` keeps a chain a slot, `double` a small directory whose slots lead to records
(code, chain), `exact` also where the word of a record stands in the text, so no false
unit is ever returned. A chain's links are bucket numbers, so a chain is one clustered
read.

Pointers in a chain are numbered in two levels: counts per (chain, range of units) give
each range its first number, and only then rows are ranked inside a range. The buckets
are the same as by one numbering of the chain, and the longest chain isn't one task.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from slicetext.functions import hashing
from slicetext.plans.design import Design

#: Units of one numbering range.
RANGE = 1 << 35


def single_pairs(units: DataFrame, design: Design, slot: Callable[[Column], Column] | None = None) -> DataFrame:
    """``(slot, unit_id)``: one pointer for each slot that a unit's words reach, made distinct in the row."""
    place = slot or (lambda w: hashing.slot(w, design.slots))
    return units.select("unit_id", F.explode(F.array_distinct(F.transform("vocab", place))).alias("slot")).select("slot", "unit_id")


def double_pairs(units: DataFrame, design: Design) -> DataFrame:
    """``(slot, code, unit_id)``, distinct in the row."""
    both = F.transform("vocab", lambda w: F.struct(hashing.slot(w, design.slots).alias("slot"), hashing.code(w, design.code_bits).alias("code")))
    return units.select("unit_id", F.explode(F.array_distinct(both)).alias("x")).select("x.slot", "x.code", "unit_id")


def word_pairs(units: DataFrame, design: Design) -> DataFrame:
    """``(slot, code, word, unit_id)``: for exact words the chain is the word's."""
    each = units.select("unit_id", F.explode("vocab").alias("word"))
    return each.select(hashing.slot(F.col("word"), design.slots).alias("slot"), hashing.code(F.col("word"), design.code_bits).alias("code"), "word", "unit_id")


def pack(pairs: DataFrame, chain: list[str], capacity: int, span: int = RANGE) -> DataFrame:
    """``pairs`` with ``bucket_no``: pointers of a chain in unit order, ``capacity`` to a bucket."""
    ranged = pairs.withColumn("span", F.floor(F.col("unit_id") / span))
    before = Window.partitionBy(*chain).orderBy("span").rowsBetween(Window.unboundedPreceding, -1)
    first = ranged.groupBy(*chain, "span").agg(F.count("*").alias("n")).select(*chain, "span", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    rank = F.row_number().over(Window.partitionBy(*chain, "span").orderBy("unit_id")) - 1
    return ranged.withColumn("rank", rank).join(first, [*chain, "span"]).withColumn("bucket_no", F.floor((F.col("first") + F.col("rank")) / capacity)).select(*pairs.columns, "bucket_no")


def buckets(pairs: DataFrame, chain: list[str], capacity: int, span: int = RANGE) -> DataFrame:
    """``(*chain, bucket_no, ptrs)``: the postings file, at most ``capacity`` pointers a row."""
    return pack(pairs, chain, capacity, span).groupBy(*chain, "bucket_no").agg(F.sort_array(F.collect_list("unit_id")).alias("ptrs"))


def directory(pairs: DataFrame, chain: list[str], capacity: int) -> DataFrame:
    """``(*chain, n_ptrs, n_buckets)``: chain lengths; a chain that isn't there is a null pointer."""
    return pairs.groupBy(*chain).agg(F.count("*").alias("n_ptrs")).withColumn("n_buckets", F.ceil(F.col("n_ptrs") / capacity))


def numbered_codes(pairs: DataFrame) -> DataFrame:
    """``(slot, code, record_no)``: the codes of a slot in order of first unit, then code."""
    first = pairs.groupBy("slot", "code").agg(F.min("unit_id").alias("first_unit"))
    number = F.row_number().over(Window.partitionBy("slot").orderBy("first_unit", "code")) - 1
    return first.select("slot", "code", number.alias("record_no"))


def records(pairs: DataFrame, design: Design) -> DataFrame:
    """``(slot, code, record_no, ibucket_no)``: intermediate records in order of first unit, then code."""
    return numbered_codes(pairs).withColumn("ibucket_no", F.floor(F.col("record_no") / design.records_capacity()))


def word_records(units: DataFrame, design: Design) -> DataFrame:
    """``(slot, code, word, at_unit, at_ordinal, record_no, ibucket_no)``: records of exact words.

    ``at_unit`` and ``at_ordinal`` point to the word's first occurrence (1-based within
    the unit); the word itself is kept here for the builder only and isn't stored.
    """
    places = units.select("unit_id", F.explode(F.transform("vocab", lambda w: F.struct(w.alias("word"), F.array_position("words", w).alias("ordinal")))).alias("x"))
    first = places.groupBy("x.word").agg(F.min(F.struct("unit_id", "x.ordinal")).alias("at"))
    placed = first.select(hashing.slot(F.col("word"), design.slots).alias("slot"), hashing.code(F.col("word"), design.code_bits).alias("code"), "word", F.col("at.unit_id").alias("at_unit"), F.col("at.ordinal").alias("at_ordinal"))
    number = F.row_number().over(Window.partitionBy("slot").orderBy("at_unit", "at_ordinal")) - 1
    return placed.withColumn("record_no", number).withColumn("ibucket_no", F.floor(F.col("record_no") / design.records_capacity(True)))


# --- searching -------------------------------------------------------------------


def single_search(postings: DataFrame, queries: DataFrame, design: Design, slot: Callable[[Column], Column] | None = None) -> DataFrame:
    """``(query_id, unit_id)`` from one-level buckets; the queries are the broadcast side."""
    place = slot or (lambda w: hashing.slot(w, design.slots))
    asked = queries.select("query_id", place(F.col("word")).alias("slot"))
    return postings.join(F.broadcast(asked), "slot").select("query_id", F.explode("ptrs").alias("unit_id"))


def indirect_pairs(numbered_units: DataFrame, design: Design) -> DataFrame:
    """One-level pointers before the simplification: positions of units, which a pointer table turns into units."""
    return single_pairs(numbered_units.select(F.col("seq").alias("unit_id"), "vocab"), design)


def indirect_search(postings: DataFrame, pointers: DataFrame, queries: DataFrame, design: Design) -> DataFrame:
    """The same search with one more access for each unit found: ``pointers(seq, unit_id)`` is looked up."""
    found = single_search(postings, queries, design).withColumnRenamed("unit_id", "seq")
    return found.join(pointers.select("seq", "unit_id"), "seq").select("query_id", "unit_id")


def double_search(postings: DataFrame, queries: DataFrame, design: Design) -> DataFrame:
    """``(query_id, unit_id)`` from two-level buckets: at most one code of the slot matches."""
    asked = queries.select("query_id", hashing.slot(F.col("word"), design.slots).alias("slot"), hashing.code(F.col("word"), design.code_bits).alias("code"))
    return postings.join(F.broadcast(asked), ["slot", "code"]).select("query_id", F.explode("ptrs").alias("unit_id"))


def exact_matches(word_recs: DataFrame, units: DataFrame, queries: DataFrame, design: Design) -> DataFrame:
    """``(query_id, word, verified, is_match)`` for each record whose code matches a query's.

    Each candidate's word pointer is followed into the text and the word there compared;
    stored words aren't used.
    """
    asked = queries.select("query_id", F.col("word").alias("asked"), hashing.slot(F.col("word"), design.slots).alias("slot"), hashing.code(F.col("word"), design.code_bits).alias("code"))
    near = word_recs.drop("word").join(F.broadcast(asked), ["slot", "code"])
    text = units.select(F.col("unit_id").alias("at_unit"), "words")
    return near.join(text, "at_unit").select("query_id", "asked", "slot", "code", "record_no", "ibucket_no", (F.element_at("words", F.col("at_ordinal").cast("int")) == F.col("asked")).alias("is_match"))


def exact_search(postings: DataFrame, word_recs: DataFrame, units: DataFrame, queries: DataFrame, design: Design) -> DataFrame:
    """``(query_id, unit_id)`` without false ones: verified records lead to their word's chain.

    ``postings`` has a chain for each (slot, code, record number).
    """
    hits = exact_matches(word_recs, units, queries, design).where("is_match").select("query_id", "slot", "code", "record_no")
    return postings.join(F.broadcast(hits), ["slot", "code", "record_no"]).select("query_id", F.explode("ptrs").alias("unit_id"))


def exact_buckets(units: DataFrame, word_recs: DataFrame, design: Design) -> DataFrame:
    """``(slot, code, record_no, bucket_no, ptrs)``: chains of exact words under their records.

    Pointers are packed by word, and only full buckets meet the records, so a frequent
    word takes part in the join with a row a bucket and not with one a pointer.
    """
    made = buckets(word_pairs(units, design), ["slot", "code", "word"], design.bucket_capacity)
    return made.join(word_recs.select("word", "record_no"), "word").select("slot", "code", "record_no", "bucket_no", "ptrs")


def ordered_search(postings: DataFrame, cuts: list[str], prefix: str) -> DataFrame:
    """Candidates of all words with a prefix: a contiguous range of order-preserving slots."""
    above = prefix[:-1] + chr(ord(prefix[-1]) + 1)
    low, high = sum(c <= prefix for c in cuts), sum(c <= above for c in cuts)
    return postings.where(F.col("slot").between(low, high)).select(F.explode("ptrs").alias("unit_id")).distinct()
