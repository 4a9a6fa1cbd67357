"""SimHash near-duplicates: fingerprints of word shingles, linked by pigeonring filtering.

A fingerprint has a bit set where more than half of the text's shingle hashes have it.
Two fingerprints link when they differ in at most ``max_bits`` places. Candidates come
from the ring of segments of the fingerprint: if the whole differs in at most ``t``
places, some segment starts a chain whose first ``l`` segments differ in at most
``floor(l * t / m)`` places for every ``l``. The leading segments whose budget is zero
are equal, so they are the join key (two of five segments, 25 or 26 bits, at ``t`` =
2); the rest of the chain is checked on the joined rows before the full distance.

Equal fingerprints are one class before anything is joined. Where more than ``DENSE``
classes share a key, longer chains take over: the segments after the leading ones whose
budget is one bit in all may leave at most one of them unequal, so each choice of that
one gives a key of more bits (38 or 39 at ``t`` = 2), and pairs missing from all of
those aren't near. Unrelated texts no longer meet there, however many there are. What is
still crowded is a ball of truly near fingerprints, whose links aren't listed pair by
pair: its members are looked up by all fingerprints at distance one (and their own),
since two of them lie within distance two exactly if they share such a neighbour, and
each is linked to the least that shares one with it. Components are the same either way
(tested at several ``dense``); other ``max_bits`` than 2 list the pairs of such a ball.

Defined cases: a null or empty text has fingerprint zero and links like any other; a
text with fewer words than a shingle is one shingle; repeated rows are members of the
same class; a null id gets the component of its class, whose id is null only if no
member has an id; empty tables give empty results; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from slicetext.functions.text import spread
from slicetext.llm.common import components, settle, tidy

#: Classes of a bucket up to which it is joined with itself.
DENSE = 64
#: Eight byte lanes that hold the bits of a byte.
LANES = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").copy().view(np.uint64).ravel()


def fingerprint(text: str | None, width: int = 3, seed: int = 42) -> int:
    """The unsigned 64-bit fingerprint of a text's ``width``-word shingles."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    if len(words) <= width:
        shingles: list | Iterator = [b" ".join(words)]
        n = 1
    else:
        shingles, n = map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False)), len(words) - width + 1
    digest = xxhash.xxh64_intdigest
    hashes = np.fromiter((digest(s, seed) for s in shingles), np.uint64, n)
    lanes = LANES[hashes.view(np.uint8).reshape(n, 8)]
    if n > 255:
        sums = np.add.reduceat(lanes, np.arange(0, n, 255), axis=0)
        counts = np.ascontiguousarray(sums).view(np.uint8).reshape(-1, 64).sum(axis=0, dtype=np.int64)
    else:
        counts = np.add.reduce(lanes, axis=0).view(np.uint8).astype(np.int64)
    return int.from_bytes(np.packbits(2 * counts > n, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, width: int = 3, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, fp)``: the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.fromiter((fingerprint(t.as_py(), width) for t in batch.column(1)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], ["k", "fp"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, fp long").withColumnRenamed("k", key)


def segments(m: int) -> list[int]:
    """Bit masks of ``m`` nearly equal segments of 64 bits."""
    cuts = [round(i * 64 / m) for i in range(m + 1)]
    return [(1 << b) - (1 << a) for a, b in zip(cuts, cuts[1:], strict=False)]


def _signed(mask: int) -> Column:
    return F.lit(mask - (1 << 64) if mask >> 63 else mask).cast("long")


def links(classes: DataFrame, max_bits: int = 2, m: int = 5, dense: int = DENSE, by: tuple[str, ...] = ()) -> DataFrame:
    """``(*by, u, v)``: pairs of different fingerprints of ``classes(*by, fp)`` whose union of links is complete.

    Rows that differ in ``by`` aren't linked.
    """
    masks = segments(m)
    budget = [n * max_bits // m for n in range(m + 1)]
    lead = max(n for n in range(m + 1) if budget[n] == 0)
    if not lead:
        raise ValueError("more segments than differing bits are needed")
    loose = [n for n in range(lead, m) if budget[n + 1] == 1]  # after the leading segments; one bit in all may differ there
    mask = lambda i, numbers: _signed(sum(masks[(i + n) % m] for n in numbers))
    place = ["i", "j", "part"]

    def shared(keys: DataFrame) -> DataFrame:
        """``keys`` of more than one class, with how many those are."""
        sizes = keys.groupBy(*by, *place).agg(F.count("*").alias("n")).where("n > 1")
        return settle(keys.join(sizes, [*by, *place]))

    def keyed(i: int, j: int, numbers: list[int]) -> Column:
        return F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.col("fp").bitwiseAND(mask(i, numbers)).alias("part"))

    leading = [*range(lead)]
    first = shared(classes.select(*by, "fp", F.explode(F.array(*(keyed(i, 0, leading) for i in range(m)))).alias("x")).select(*by, "fp", "x.*"))
    longer = F.array(*(F.array(*(keyed(i, j + 1, [*leading, *(n for n in loose if n != out)]) for j, out in enumerate(loose or [m]))) for i in range(m)))
    crowded = first.where(F.col("n") > dense).select(*by, "fp", F.explode(F.element_at(longer, F.col("i") + 1)).alias("x")).select(*by, "fp", "x.*")
    tidy(classes.sparkSession)
    second = shared(crowded)

    ball = F.col("n") > dense if max_bits == 2 else F.lit(False)
    few = first.where(F.col("n") <= dense).unionByName(second.where(~ball)).drop("n")
    apart = F.col("fp").bitwiseXOR(F.col("other"))
    fits = F.coalesce(*(F.when(F.col("i") == i, F.array(*(F.bit_count(apart.bitwiseAND(mask(i, range(n)))) <= budget[n] for n in range(lead + 1, m)))) for i in range(m)))
    near = few.join(few.withColumnRenamed("fp", "other"), [*by, *place]).where((F.col("fp") < F.col("other")) & F.forall(fits, lambda ok: ok) & (F.bit_count(apart) <= max_bits))

    around = F.array(F.col("fp"), *(F.col("fp").bitwiseXOR(_signed(1 << b)) for b in range(64)))
    probes = second.where(ball).select(*by, "fp").distinct().select(*by, "fp", F.explode(around).alias("at"))
    least = F.min("fp").over(Window.partitionBy(*by, "at"))  # at most 65 rows share one
    starred = probes.select(*by, F.col("fp").alias("u"), least.alias("v")).where("u <> v").distinct()
    return near.select(*by, F.col("fp").alias("u"), F.col("other").alias("v")).unionByName(starred)


def near_duplicates(docs: DataFrame, max_bits: int = 2, width: int = 3, key: str = "doc_id", text: str = "text", dense: int = DENSE, m: int = 5) -> DataFrame:
    """``(key, fp, component_id)``: the smallest key that links reach from each row."""
    prints = settle(fingerprints(docs, width, key, text))
    classes = prints.groupBy("fp").agg(F.min(key).alias("least"))
    roots = components(links(classes.select("fp"), max_bits, m, dense))
    rooted = settle(classes.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root")))
    named = rooted.join(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "root").select("fp", "component_id")
    return prints.join(named, "fp").select(key, "fp", "component_id")


def op6_simhash_components(spark, sf_dir: str) -> DataFrame:
    found = near_duplicates(spread(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
