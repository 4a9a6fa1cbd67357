import math
import struct
import zlib
from collections import Counter

import pytest
import xxhash
from pyspark.sql import functions as F

from slicetext.llm import rendezvous


def test_whole_table(spark, small, docs):
    rows = rendezvous.op9_rendezvous_shards(spark, small).collect()
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert len(rows) == len(texts)
    for r in rows:
        raw = texts[r["doc_id"]].encode()
        assert (r["size"], r["text_crc32"], r["law"]) == (len(raw) + 1, zlib.crc32(raw), "key")
        assert r["grown_shard"] in (r["shard"], 16)
    for shard, n in Counter(r["shard"] for r in rows).items():
        assert 0 <= shard < 16 and sorted(r["slot"] for r in rows if r["shard"] == shard) == list(range(n))


def test_weights_and_few_moves(spark):
    keys = spark.range(20_000).select(F.col("id").alias("k"))
    got = keys.select(rendezvous.shard_of(F.col("k"), 4, [1, 1, 2, 4]).alias("a"), rendezvous.shard_of(F.col("k"), 5, [1, 1, 2, 4, 2]).alias("b"))
    counts = {r["a"]: r["count"] for r in got.groupBy("a").count().collect()}
    assert counts[3] / 20_000 == pytest.approx(0.5, abs=0.02) and counts[2] / 20_000 == pytest.approx(0.25, abs=0.02)
    assert got.where("a <> b AND b <> 4").count() == 0
    assert got.where("b = 4").count() / 20_000 == pytest.approx(0.2, abs=0.02)
    with pytest.raises(ValueError):
        rendezvous.shard_of(F.col("k"), 2, [1, 0])


def test_odd_documents(spark, odd, none):
    rows = rendezvous.assign(odd, 3).collect()
    assert len(rows) == odd.count()
    assert {(r["size"], r["text_crc32"]) for r in rows if r["doc_id"] in (2, 3)} == {(1, 0)}
    for shard in range(3):
        own = sorted(r["slot"] for r in rows if r["shard"] == shard)
        assert own == list(range(len(own)))
    assert rendezvous.assign(none).count() == 0


def test_a_hot_key_is_one_row_of_the_exchange(spark):
    hot = spark.range(5000).select(F.lit(7).cast("long").alias("doc_id"), F.lit("same").alias("text"))
    assert sorted(r["slot"] for r in rendezvous.assign(hot).collect()) == list(range(5000))
    plan = rendezvous.assign(hot)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def winner(key, n, weights=None):
    """The shard of the largest draw, computed without Spark."""
    seed, best = xxhash.xxh64_intdigest(struct.pack("<q", key), 42), None
    for shard in range(n):
        uniform = ((xxhash.xxh64_intdigest(struct.pack("<i", shard), seed) >> 11) + 0.5) / 2**53
        draw = ((weights[shard] if weights else 1.0) / -math.log(uniform), -shard)
        best = draw if best is None or draw > best else best
    return -best[1]


def test_winners_by_definition(spark, small):
    rows = rendezvous.op9_rendezvous_shards(spark, small).collect()
    assert len(rows) == spark.read.parquet(f"{small}/documents.parquet").count()
    for r in rows:
        assert r["shard"] == winner(r["doc_id"], 16) and r["grown_shard"] == winner(r["doc_id"], 17)
    weights = [1.0, 5.0, 0.5, 2.0]
    frame = spark.range(500).withColumnRenamed("id", "shard").withColumn("text", F.lit("x"))
    found = rendezvous.assign(frame, 4, weights, key="shard").collect()
    assert {r["key"]: r["shard"] for r in found} == {k: winner(k, 4, weights) for k in range(500)}
