"""Bitmaps over units: 1-based sequence numbers in segments of 32,768, Spark's own layout."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SEGMENT = 32_768


def segment(seq: Column) -> Column:
    return F.bitmap_bucket_number(seq)


def collect(seq: Column) -> Column:
    """Aggregate: the bitmap of the sequence numbers of one segment."""
    return F.bitmap_construct_agg(F.bitmap_bit_position(seq))


def decode(bitmaps: DataFrame, bits: str = "bits", at: str = "segment") -> DataFrame:
    """``bitmaps`` with a row ``seq`` for each set bit: eight bytes at a time, those that aren't zero byte by byte."""
    rest = [c for c in bitmaps.columns if c != bits]
    words = F.transform(F.sequence(F.lit(0), F.lit(SEGMENT // 64 - 1)), lambda i: F.struct(i.alias("at"), F.substring(F.col(bits), i * 8 + 1, F.lit(8)).alias("part")))
    some = bitmaps.select(*rest, F.explode(F.filter(words, lambda w: w["part"] != F.unhex(F.lit("00" * 8)))).alias("w"))
    held = F.transform(F.sequence(F.lit(0), F.lit(7)), lambda i: F.struct(i.alias("at"), F.conv(F.hex(F.substring(F.col("w.part"), i + 1, F.lit(1))), 16, 10).cast("long").alias("value")))
    each = some.select(*rest, "w.at", F.explode(F.filter(held, lambda b: b["value"] != 0)).alias("b"))
    set_ = each.select(*rest, "at", "b", F.explode(F.filter(F.sequence(F.lit(0), F.lit(7)), lambda i: F.getbit(F.col("b.value"), i) == 1)).alias("bit"))
    return set_.select(*rest, ((F.col(at) - 1) * SEGMENT + F.col("at") * 64 + F.col("b.at") * 8 + F.col("bit") + 1).alias("seq"))
