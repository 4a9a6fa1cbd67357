"""Sharding by rendezvous hashing of stable record keys over weighted shards.

Every shard draws a number for a key, ``weight / -ln(u)`` with ``u`` uniform in
(0, 1) from a hash of key and shard; the largest draw wins, ties to the smaller
shard. A further shard only takes the rows whose new draw is the largest, so nothing
moves between old shards, and a shard's share follows its weight.

Only built-in expressions run. Equal rows are counted before the shuffle and spread
again afterwards, so a key or a group of copies with a third of all rows is one row
of the exchange. Numbers within a shard come from two levels: each shard is cut into
``SUBS`` ranges of hashes, whose row counts (at most ``n_shards * SUBS`` numbers, a
fixed size) give each range its first number.

Defined cases: a null key is a key like any other; a null text has size 1 and check
sum 0, as an empty one; repeated rows get numbers of their own; an empty table gives
an empty result; columns besides the key and the text are not read; a key column that
has the name of a result column is returned as ``key``.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Hash ranges of a shard; also the parallelism of numbering a shard.
SUBS = 1024


def shard_of(key: Column, n_shards: int, weights: Sequence[float] | None = None) -> Column:
    """The shard, 0 to ``n_shards - 1``, that wins ``key``; equal weights by default."""
    weights = [1.0] * n_shards if weights is None else [float(w) for w in weights]
    if len(weights) != n_shards or n_shards < 1 or min(weights) <= 0:
        raise ValueError("one positive weight is needed for each of one or more shards")
    draws = []
    for shard, weight in enumerate(weights):
        uniform = (F.shiftrightunsigned(F.xxhash64(key, F.lit(shard)), 11).cast("double") + 0.5) / F.lit(float(2**53))
        draws.append(F.struct((F.lit(weight) / -F.ln(uniform)).alias("draw"), F.lit(-shard).alias("tie")))
    return -F.array_max(F.array(*draws))["tie"]


def assign(docs: DataFrame, n_shards: int = 16, weights: Sequence[float] | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, size, text_crc32, shard, slot, grown_shard)`` for every row of ``docs``.

    ``grown_shard`` is the winner with one more shard, of the mean weight. ``slot``
    numbers each shard's rows without a gap, ordered by hash range, key, size and
    check sum, so the numbers don't depend on partitioning.
    """
    wider = [*(weights or [1.0] * n_shards)]
    wider.append(sum(wider) / n_shards)
    keys = docs.select(F.col(key).alias("k"), F.col(text).alias("t"))
    placed = [shard_of(F.col("k"), n_shards, weights).alias("shard"), F.pmod(F.xxhash64("k", F.lit("slot")), F.lit(SUBS)).cast("int").alias("sub")]

    ranges = keys.select(*placed).groupBy("shard", "sub").agg(F.count("*").alias("n"))
    before = Window.partitionBy("shard").orderBy("sub").rowsBetween(Window.unboundedPreceding, -1)
    first = ranges.select("shard", "sub", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))

    body = F.coalesce("t", F.lit(""))
    alike = keys.select("k", (F.octet_length(body).cast("long") + 1).alias("size"), F.crc32(body).alias("text_crc32")).groupBy("k", "size", "text_crc32").agg(F.count("*").alias("n"))
    within = Window.partitionBy("shard", "sub").orderBy("k", "size", "text_crc32").rowsBetween(Window.unboundedPreceding, -1)
    numbered = alike.select("*", *placed).withColumn("start", F.coalesce(F.sum("n").over(within), F.lit(0)))
    spread = numbered.join(F.broadcast(first), ["shard", "sub"]).select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("i"))
    return spread.select(
        F.col("k").alias("key" if key in ("size", "text_crc32", "shard", "slot", "grown_shard") else key), "size", "text_crc32", "shard", (F.col("first") + F.col("start") + F.col("i")).alias("slot"),
        shard_of(F.col("k"), n_shards + 1, wider).alias("grown_shard"),
    )


def op9_rendezvous_shards(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return assign(docs).select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")
