"""Exact top-k inner products over a bit-sliced index.

Every component is quantised to an integer and each of its binary digits is a bitmap
over the rows of a block. A query's score bitmaps are sums of those slices: digit ``j``
of a query component adds the attribute's slices shifted by ``j``; full adders work on
three bitmaps at a time, digit by digit. A negative component adds the complement, so
all sums are positive and differ from the score by a constant of the query. The ``k``
rows are then selected from the most significant slice downward: rows with the bit set
are in if they are at most ``k``, else the rest drops out. Rows still tied at the end
are the boundary; their scores are equal and the smaller ids win. The selected rows'
scores are read off the sums in whole numbers, so no vectors are kept beside the slices.

Rows are dealt to blocks of about ``BLOCK``, whose index (slices and ids) is built once
and written to the shared folder, and queries to chunks of ``CHUNK``; every (block, group
of chunks) is a task that returns ``k`` rows a query, of which the best ``k`` are taken.
A block's index goes to as many tasks as there are groups of chunks and a chunk to as
many as there are blocks; nothing is gathered on the driver.

Defined cases: vectors that are null, or hold a null or non-finite component, take no
part; all others do, however large: numbers beyond 64 bits are handled as whole numbers
of any size, ranks follow the exact scores, and a score outside of 64 bits is given as
the nearest number inside (ranked by its true value). Vectors of unequal length aren't
compared; a row with the query's id is the query's own; other repeated rows are
candidates each; a null id takes no part; fewer candidates than ``k`` are all returned;
extra columns are not read.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from math import ceil

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slicetext.llm.common import settle

BLOCK, CHUNK, GROUP = 8192, 64, 8
SCALE = 256
#: Queries: the ids that this divides.
QUERY_STEP = 50
#: Quantised components below this fit machine integers, with room for their differences.
NARROW = 2.0**60
LOW, HIGH = -(2**63), 2**63 - 1


def whole(values: np.ndarray, scale: int = SCALE) -> np.ndarray:
    """``floor(scale * x)`` of doubles as 64-bit integers, or as Python's where one needs more."""
    with np.errstate(over="ignore"):
        scaled = np.floor(values * scale)
    if not scaled.size or np.abs(scaled).max() < NARROW:
        return scaled.astype(np.int64)
    exact = [int(s) if abs(s) < NARROW else int(x) * scale for x, s in zip(values.ravel().tolist(), scaled.ravel().tolist(), strict=True)]
    return np.array(exact, object).reshape(values.shape)


class SlicedBlock:
    """Slices of the integer vectors of some rows, ordered by id."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, vectors = ids[order], vectors[order]
        n = len(ids)
        self.low = [int(x) for x in vectors.min(axis=0)]
        above = vectors - vectors.min(axis=0)
        self.digits = [int(x).bit_length() for x in above.max(axis=0)]
        self.words = ceil(n / 64)
        plain = np.zeros((sum(self.digits), self.words * 8), np.uint8)
        at, size = 0, ceil(n / 8)
        for d, width in enumerate(self.digits):
            column = above[:, d].copy()
            for b in range(width):
                plain[at + b, :size] = np.packbits(((column >> b) & 1).astype(np.uint8), bitorder="little")
            at += width
        self.plain = plain.view(np.uint64).reshape(sum(self.digits), self.words)

    def ready(self) -> SlicedBlock:
        """With the complements, which aren't stored."""
        self.first = np.cumsum([0, *self.digits])
        self.slices = np.concatenate([self.plain, ~self.plain])
        valid = np.zeros(self.words * 64, np.uint8)
        valid[: len(self.ids)] = 1
        self.valid = np.packbits(valid, bitorder="little").view(np.uint64)
        return self

    def sums(self, query: list[int]) -> list[np.ndarray]:
        """Bitmaps of the scores plus the query's constant, least significant first."""
        total = len(self.slices) // 2
        columns: list[list[int]] = []
        for d, value in enumerate(query):
            base = int(self.first[d]) + (total if value < 0 else 0)
            size, j = abs(value), 0
            while size:
                if size & 1:
                    for b in range(self.digits[d]):
                        while len(columns) <= j + b:
                            columns.append([])
                        columns[j + b].append(base + b)
                size >>= 1
                j += 1
        out, carried, at = [], np.zeros((0, self.words), np.uint64), 0
        while at < len(columns) or len(carried):
            now = np.concatenate([self.slices[columns[at]], carried]) if at < len(columns) and columns[at] else carried
            moved = []
            while len(now) > 1:
                three = len(now) // 3
                if three:
                    a, b, c = now[:three], now[three : 2 * three], now[2 * three : 3 * three]
                    half = a ^ b
                    moved.append((a & b) | (half & c))
                    now = np.concatenate([half ^ c, now[3 * three :]])
                else:
                    moved.append((now[:1] & now[1:2]))
                    now = now[:1] ^ now[1:2]
            out.append(now[0] if len(now) else np.zeros(self.words, np.uint64))
            carried = np.concatenate(moved) if moved else np.zeros((0, self.words), np.uint64)
            at += 1
        return out

    def top(self, own: int, query: list[int], k: int) -> tuple[np.ndarray, list[int]]:
        """Places and scores of the ``k`` best rows other than those whose id is ``own``."""
        low, high = np.searchsorted(self.ids, own, "left"), np.searchsorted(self.ids, own, "right")
        tied = self.valid.copy()
        for at in range(low, high):
            tied[at >> 6] &= ~np.uint64(1 << (at & 63))
        sure = np.zeros(self.words, np.uint64)
        sums = self.sums(query)
        for digit in reversed(sums):
            more = sure | (tied & digit)
            held = int(np.bitwise_count(more).sum())
            if held > k:
                tied &= digit
            else:
                sure, tied = more, tied & ~digit
                if held == k:
                    tied[:] = 0
                    break
        certain = places(sure)
        at = np.concatenate([certain, places(tied)[: k - len(certain)]])
        constant = sum(q * low if q >= 0 else q * (low + (1 << width) - 1) for q, low, width in zip(query, self.low, self.digits, strict=True))
        scores = [constant] * len(at)
        word, bit = at >> 6, (at & 63).astype(np.uint64)
        for j, digit in enumerate(sums):
            for i in np.flatnonzero((digit[word] >> bit) & np.uint64(1)).tolist():
                scores[i] += 1 << j
        return at, scores


def places(bitmap: np.ndarray) -> np.ndarray:
    """Numbers of the set bits."""
    words = np.flatnonzero(bitmap)
    bits = np.unpackbits(bitmap[words].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    row, bit = np.nonzero(bits)
    return words[row] * 64 + bit


def ordered(score: int) -> bytes | None:
    """Bytes that sort as scores beyond 64 bits do; none for the others."""
    if LOW <= score <= HIGH:
        return None
    size = (abs(score).bit_length() + 7) // 8
    raw = size.to_bytes(4) + abs(score).to_bytes(size)
    return raw if score > 0 else bytes(255 - b for b in raw)


def usable(vectors: DataFrame, key: str, vector: str) -> DataFrame:
    """``(id, x, dims)``: rows that take part, as doubles."""
    doubles = vectors.select(F.col(key).alias("id"), F.col(vector).cast("array<double>").alias("x")).where("id is not null and x is not null")
    finite = F.forall("x", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf")))
    return doubles.where(finite).select("id", "x", F.size("x").alias("dims"))


def top_k(vectors: DataFrame, k: int = 5, step: int = QUERY_STEP, key: str = "vec_id", vector: str = "embedding", block: int = BLOCK, chunk: int = CHUNK, group: int = GROUP) -> DataFrame:
    """``(query_id, rank, key, score)``: the best rows for each row whose id ``step`` divides."""
    rows = usable(vectors, key, vector)
    n, asked = rows.agg(F.count("*"), F.count(F.when(F.pmod("id", F.lit(step)) == 0, 1))).first()
    n_blocks, n_chunks = max(1, ceil(n / block)), max(1, ceil(asked / chunk))
    n_groups = ceil(n_chunks / group)

    def stack(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
        return pdf["id"].to_numpy(np.int64), whole(np.stack(pdf["x"].to_numpy()).astype(np.float64))

    def index(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"dims": [len(pdf["x"].iloc[0])], "body": [pickle.dumps(SlicedBlock(*stack(pdf)))]})

    def asking(pdf: pd.DataFrame) -> pd.DataFrame:
        ids, values = stack(pdf)
        return pd.DataFrame({"dims": [values.shape[1]], "body": [pickle.dumps((ids.tolist(), values.tolist()))]})

    held = "dims int, body binary"
    dealt = rows.withColumn("part", F.pmod(F.monotonically_increasing_id(), F.lit(n_blocks)).cast("int"))  # any way of dealing gives the same result
    blocks = settle(dealt.groupBy("dims", "part").applyInPandas(index, held))
    chunks = rows.where(F.pmod("id", F.lit(step)) == 0).withColumn("part", F.pmod(F.xxhash64("id"), F.lit(n_chunks)).cast("int"))
    chunks = settle(chunks.groupBy("dims", "part").applyInPandas(asking, held))
    left = blocks.withColumn("b", F.pmod(F.xxhash64("body"), F.lit(n_blocks * 64)))
    numbers = left.groupBy(F.col("dims").alias("wide"), F.col("b").alias("to")).count().drop("count")
    left = left.withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(n_groups - 1))))
    right = chunks.withColumn("g", F.pmod(F.xxhash64("body"), F.lit(n_groups)).cast("int")).join(numbers, F.col("dims") == F.col("wide")).select("dims", F.col("to").alias("b"), "g", "body")

    def search(mine: pd.DataFrame, theirs: pd.DataFrame) -> pd.DataFrame:
        out: list[tuple] = []
        for body in mine["body"]:
            known = pickle.loads(body).ready()
            for asked in theirs["body"]:
                for own, query in zip(*pickle.loads(asked), strict=True):
                    at, scores = known.top(own, query, k)
                    out += [(own, i, min(max(s, LOW), HIGH), (s > HIGH) - (s < LOW), ordered(s)) for i, s in zip(known.ids[at].tolist(), scores, strict=True)]
        columns = list(zip(*out, strict=True)) or [()] * 5
        return pd.DataFrame(dict(zip(("query_id", "found", "score"), (np.array(c, np.int64) for c in columns[:3]), strict=True)) | {"beyond": np.array(columns[3], np.int32), "true": pd.Series(columns[4], dtype=object)})

    keys = ["dims", "b", "g"]
    pairs = left.select(*keys, "body").groupBy(*keys).cogroup(right.toDF(*keys, "body").groupBy(*keys)).applyInPandas(search, "query_id long, found long, score long, beyond int, true binary")
    order = Window.partitionBy("query_id").orderBy(F.desc("beyond"), F.desc("true"), F.desc("score"), "found")
    ranked = pairs.withColumn("rank", F.row_number().over(order).cast("int")).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", F.col("found").alias(key), "score")


def op4_bitsliced_top5(spark, sf_dir: str) -> DataFrame:
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


#: The same by all inner products, for the SQL check.
OP4_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS q
  FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT a.vec_id AS query_id, b.vec_id AS vec_id,
         CAST(list_sum(list_transform(range(1, len(a.q) + 1), lambda i: a.q[i] * b.q[i])) AS BIGINT) AS score
  FROM v a JOIN v b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id AND len(a.q) = len(b.q)
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
