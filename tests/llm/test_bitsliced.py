import math
from fractions import Fraction

import duckdb
import numpy as np
import pytest

from slicetext.llm import bitsliced


def exact(v, q):
    return sum(int(a) * int(b) for a, b in zip(v, q))


def test_block_against_products():
    rng = np.random.default_rng(1)
    for turn in range(200):
        n, d = rng.integers(1, 200), rng.integers(1, 5)
        vectors, ids = rng.integers(-3, 4, (n, d)), rng.permutation(2 * n)[:n] if rng.random() < 0.7 else rng.integers(0, 9, n)
        query = rng.integers(-4, 5, d)
        if turn % 5 == 0:  # large components, beyond 64 bits in every tenth case
            vectors, query = vectors * 17_920_123, query * 17_920_001
            if turn % 10 == 0:
                vectors, query = vectors.astype(object) * 3**60 + 1, query.astype(object) * 7**50
        block, own, k = bitsliced.SlicedBlock(ids, vectors).ready(), int(ids[0]), int(rng.integers(1, 7))
        at, scores = block.top(own, query.tolist(), k)
        got = sorted((-s, int(block.ids[a])) for a, s in zip(at, scores))
        assert got == sorted((-exact(v, query), int(i)) for v, i in zip(vectors, ids) if i != own)[:k]


def test_order_of_scores_beyond_64_bits():
    rng = np.random.default_rng(2)
    scores = sorted({int(s) * 10**e for s in rng.integers(-99, 99, 60) for e in (0, 17, 19, 40, 300)})
    key = [((s > bitsliced.HIGH) - (s < bitsliced.LOW), bitsliced.ordered(s) or b"", min(max(s, bitsliced.LOW), bitsliced.HIGH)) for s in scores]
    assert key == sorted(key)


def test_large_components(spark):
    """No finite vector is left out: components of 70,000 (as by SQL), and of any size (as by whole numbers)."""
    rng = np.random.default_rng(3)
    values = rng.normal(size=(300, 4)) * rng.choice([1, 70_000.0], (300, 1))
    vectors = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(values)], "vec_id long, embedding array<double>")
    got = sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in bitsliced.top_k(vectors, block=64).collect())
    con = duckdb.connect()
    embeddings = vectors.toPandas()  # noqa: F841
    assert got == sorted(con.sql(bitsliced.OP4_SQL).fetchall()) and len(got) == 30

    huge = [(i, [float(x) for x in rng.normal(size=2) * 10.0 ** rng.choice([0, 6, 30, 300, 307])]) for i in range(200)]
    frame = spark.createDataFrame(huge, "vec_id long, embedding array<double>")
    whole = {i: [math.floor(Fraction(x) * 256) for x in v] for i, v in huge}
    want = []
    for q in range(0, 200, 50):
        best = sorted((-exact(v, whole[q]), i) for i, v in whole.items() if i != q)[:5]
        want += [(q, n + 1, i, min(max(-s, bitsliced.LOW), bitsliced.HIGH)) for n, (s, i) in enumerate(best)]
    assert sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in bitsliced.top_k(frame, block=50).collect()) == want


@pytest.mark.parametrize("block", [97, 8192])
def test_table_against_all_products(spark, small, block):
    vectors = spark.read.parquet(f"{small}/embeddings.parquet")
    got = sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in bitsliced.top_k(vectors, block=block, chunk=4, group=2).collect())
    con = duckdb.connect()
    con.sql(f"CREATE VIEW embeddings AS SELECT * FROM '{small}/embeddings.parquet'")
    assert got == sorted(con.sql(bitsliced.OP4_SQL).fetchall())


def test_odd_vectors(spark):
    rows = [(0, [0.5, 0.25]), (50, [0.5, 0.25]), (1, [0.5, 0.25]), (1, [0.5, 0.25]), (2, None), (3, [None, 0.1]), (4, [math.nan, 0.0]), (5, [math.inf, 0.0]), (6, [1.0]), (None, [1.0, 1.0]), (7, [0.001, -0.001]), (100, [])]
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("*", "1 AS score", "2 AS rank")
    got = sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in bitsliced.top_k(vectors).collect())
    assert got == [(0, 1, 1, 20480), (0, 2, 1, 20480), (0, 3, 50, 20480), (0, 4, 7, -64), (50, 1, 0, 20480), (50, 2, 1, 20480), (50, 3, 1, 20480), (50, 4, 7, -64)]
    assert bitsliced.top_k(vectors.limit(0)).count() == 0
