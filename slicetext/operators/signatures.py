"""Methods that superimpose signatures: by row, by coded row, and by plain bit slice.

All three store the same abstract bit matrix of units by positions. The matrix is built
by expressions inside the row; only slices need a shuffle, on (segment, slice), with
bitmaps combined before it. The superimposing scheme (positions in arithmetic
progression modulo a prime width) and the row code are this library's own choice.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from slicetext.functions import bitmaps, hashing
from slicetext.plans.design import Design

#: Bits of one stored number of a row signature, so that a shift never reaches the sign.
CHUNK = 32

Places = Callable[[Column], Column]


def placing(design: Design) -> Places:
    """Word to array of bit positions: what a new row method changes, and with it every other method."""
    return lambda word: hashing.positions(word, design.width, design.m)


def bits_set(vocab: Column, places: Places) -> Column:
    """The sorted distinct positions that a unit's words set."""
    return F.array_sort(F.array_distinct(F.flatten(F.transform(vocab, places))))


# --- by row, plain ---------------------------------------------------------------


def row_signatures(units: DataFrame, design: Design, places: Places | None = None) -> DataFrame:
    """``(unit_id, sig)``: each unit's bits as an array of numbers of ``CHUNK`` bits.

    OR is a partial aggregate and a unit's positions are made where the unit is, so what
    is shuffled is one finished row a unit.
    """
    at = units.select("unit_id", F.explode_outer(F.flatten(F.transform("vocab", places or placing(design)))).alias("p"))
    at = at.select("unit_id", (F.col("p") / CHUNK).cast("int").alias("c"), F.pow(F.lit(2), F.pmod("p", F.lit(CHUNK))).cast("long").alias("bit"))
    chunks = [F.coalesce(F.bit_or(F.when(F.col("c") == c, F.col("bit"))), F.lit(0).cast("long")) for c in range(-(-design.width // CHUNK))]
    return at.groupBy("unit_id").agg(F.array(*chunks).alias("sig"))


def row_signatures_local(units: DataFrame, design: Design, places: Places | None = None) -> DataFrame:
    """The same without a shuffle, inside the row: for short units and narrow signatures, as it scans them once a chunk."""
    found = units.select("unit_id", bits_set(F.col("vocab"), places or placing(design)).alias("at"))
    bit = lambda s, p: s.bitwiseOR(F.pow(F.lit(2), F.pmod(p, F.lit(CHUNK))).cast("long"))
    part = lambda c: F.aggregate(F.filter(F.col("at"), lambda p: (p / CHUNK).cast("int") == c), F.lit(0).cast("long"), bit)
    return found.select("unit_id", F.transform(F.sequence(F.lit(0), F.lit(-(-design.width // CHUNK) - 1)), part).alias("sig"))


def weight(sig: Column) -> Column:
    """How many bits of a row signature are set."""
    return F.aggregate(sig, F.lit(0), lambda s, x: s + F.bit_count(x))


def row_search(rows: DataFrame, queries: DataFrame, design: Design, places: Places | None = None) -> DataFrame:
    """``(query_id, unit_id)``: candidates of a scan of all rows for a set of words at once.

    The queries are a stated, small set; each row tests the query's ``m`` bits in turn.
    """
    asked = queries.select("query_id", (places or placing(design))(F.col("word")).alias("at"))
    has = F.forall("at", lambda p: F.getbit(F.element_at("sig", (p / CHUNK).cast("int") + 1), F.pmod(p, F.lit(CHUNK))) == 1)
    return rows.join(F.broadcast(asked), has).select("query_id", "unit_id")


# --- by row, coded: one bit a word -------------------------------------------------


def coded_rows(units: DataFrame, design: Design) -> DataFrame:
    """``(unit_id, sparse)``: sorted distinct slots of a unit, one bit a word in a row of ``slots`` bits."""
    return units.select("unit_id", F.array_sort(F.array_distinct(F.transform("vocab", lambda w: hashing.slot(w, design.slots)))).alias("sparse"))


def block_size(n_set: Column, slots: int) -> Column:
    """Bits of a row block: about one set bit a block, as a power of two, so offsets are whole bits."""
    ideal = F.greatest(F.lit(1.0), slots * F.lit(0.6931471805599453) / F.greatest(n_set, F.lit(1)))
    return F.pow(F.lit(2), F.floor(F.log2(ideal))).cast("long")


def coded_bits(sparse: Column, slots: int) -> Column:
    """Size of a coded row: a flag a block, a unary count for each block in use, an offset for each bit."""
    size = block_size(F.size(sparse), slots)
    n = F.size(sparse).cast("long")
    return F.ceil(F.lit(slots) / size).cast("long") + n + n * F.round(F.log2(size)).cast("long")


def encode_row(slots_set: list[int], slots: int) -> bytes:
    """A coded row as bytes: one for the block size, then flags, counts and offsets, packed."""
    n = len(slots_set)
    size = 1 << int(np.floor(np.log2(max(1.0, slots * np.log(2) / max(n, 1)))))
    width, blocks = size.bit_length() - 1, -(-slots // size)
    held: dict[int, list[int]] = {}
    for s in sorted(slots_set):
        held.setdefault(s // size, []).append(s % size)
    bits = [int(b in held) for b in range(blocks)]
    for b in sorted(held):
        bits += [1] * (len(held[b]) - 1) + [0]
    for b in sorted(held):
        bits += [(x >> i) & 1 for x in held[b] for i in range(width)]
    return bytes([width]) + np.packbits(np.array(bits, np.uint8)).tobytes()


def decode_row(coded: bytes, slots: int) -> list[int]:
    width = coded[0]
    size = 1 << width
    blocks = -(-slots // size)
    bits = np.unpackbits(np.frombuffer(coded[1:], np.uint8)).tolist()
    used, at, counts = [b for b in range(blocks) if bits[b]], blocks, []
    for _ in used:
        n = 1
        while bits[at]:
            n, at = n + 1, at + 1
        counts.append(n)
        at += 1
    out = []
    for b, n in zip(used, counts, strict=True):
        for _ in range(n):
            out.append(b * size + sum(bits[at + i] << i for i in range(width)))
            at += width
    return sorted(out)


def with_code(rows: DataFrame, slots: int) -> DataFrame:
    """``coded_rows`` with the bytes of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([encode_row(x, slots) for x in batch.column(1).to_pylist()], pa.binary())], ["unit_id", "sparse", "coded"])

    return rows.select("unit_id", "sparse").mapInArrow(run, "unit_id long, sparse array<long>, coded binary")


def coded_search(rows: DataFrame, queries: DataFrame, design: Design) -> DataFrame:
    """Candidates of a scan of coded rows: each row's slots meet the queries' by hash."""
    asked = queries.select("query_id", hashing.slot(F.col("word"), design.slots).alias("slot"))
    return rows.select("unit_id", F.explode("sparse").alias("slot")).join(F.broadcast(asked), "slot").select("query_id", "unit_id")


# --- by slice, plain -----------------------------------------------------------------


def numbered(units: DataFrame, parts: int = 64) -> DataFrame:
    """``units`` with ``seq`` from 1 in unit order: counts per range of ids, then ranks inside a range."""
    ends = units.agg(F.min("unit_id").alias("low"), F.max("unit_id").alias("high"))
    part = F.floor((F.col("unit_id") - F.col("low")) * F.lit(parts) / (F.col("high") - F.col("low") + 1)).cast("int")
    ranged = units.crossJoin(F.broadcast(ends)).withColumn("part", part).drop("low", "high")  # one row
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # at most `parts` rows
    bases = ranged.groupBy("part").agg(F.count("*").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    rank = F.row_number().over(Window.partitionBy("part").orderBy("unit_id"))
    return ranged.join(F.broadcast(bases), "part").withColumn("seq", F.col("base") + rank).drop("part", "base")


def slices(numbered_units: DataFrame, design: Design, places: Places | None = None) -> DataFrame:
    """``(slice, segment, bits)``: one bitmap for each position and 32,768 units in which it is set."""
    at = numbered_units.select("seq", F.explode(bits_set(F.col("vocab"), places or placing(design))).alias("slice"))
    return at.groupBy("slice", bitmaps.segment(F.col("seq")).alias("segment")).agg(bitmaps.collect(F.col("seq")).alias("bits"))


def slice_search(stored: DataFrame, pointers: DataFrame, queries: DataFrame, design: Design, places: Places | None = None) -> DataFrame:
    """``(query_id, unit_id)``: read ``m`` slices a query, AND them segment by segment, decode what is left.

    A segment without one of the slices can't hold a candidate; only segments with all
    ``m`` are decoded. ``pointers(seq, unit_id)`` is the pointer table.
    """
    asked = queries.select("query_id", F.explode(F.array_distinct((places or placing(design))(F.col("word")))).alias("slice"))
    needed = queries.select("query_id", F.size(F.array_distinct((places or placing(design))(F.col("word")))).alias("m"))
    met = stored.join(F.broadcast(asked), "slice").groupBy("query_id", "segment").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("found"))
    left = met.join(F.broadcast(needed), "query_id").where("found = m").select("query_id", "segment", "bits")
    return bitmaps.decode(left).join(pointers.select("seq", "unit_id"), "seq").select("query_id", "unit_id")


def preallocation(width: int, disk_bytes: int, share: float) -> tuple[int, float]:
    """Bytes to set aside for all slices and for each, where an index takes ``share`` of a disk."""
    return int(disk_bytes * share), disk_bytes * share / width
