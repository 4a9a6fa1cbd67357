"""What the simulation measures: false drops, page reads, space and insertions.

A grid of designs is a small frame joined to the units, so all designs of an experiment
are built and measured in one job. The counting rules are the model's: one read for the
directory, one for each bucket up to the match (all on a miss), one for each word
pointer followed, one for each bucket of the chain.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from slicetext.functions import hashing
from slicetext.functions.held import hold_too
from slicetext.plans.design import DOUBLE, EXACT, SINGLE, Design


def grid_of(spark: SparkSession, designs: list[tuple[int, str, Design]]) -> DataFrame:
    """``(design_id, method, ...)`` with capacities of buckets; a few rows."""
    rows = [
        (i, method, d.slots, d.code_bits, d.bucket_capacity, d.records_capacity(method == EXACT) if method != SINGLE else 1, d.posting_bucket, d.record_bucket, d.pointer, d.page, d.byte_bits, d.width)
        for i, method, d in designs
    ]
    return spark.createDataFrame(rows, "design_id int, method string, slots long, code_bits long, cap long, rcap long, posting_bucket long, record_bucket long, pointer long, page long, byte_bits long, width long")


def _keyed(words: DataFrame, grid: DataFrame) -> DataFrame:
    """Words crossed with the designs of a grid, with slot and code in each; for words or queries, not for pairs."""
    both = words.crossJoin(F.broadcast(grid.select("design_id", "method", "slots", "code_bits", "cap", "rcap")))
    return both.withColumns({"slot": hashing.slot(F.col("word"), F.col("slots")), "code": hashing.code(F.col("word"), F.col("code_bits"))})


def _spelled(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, pa.DictionaryArray]:
    """Units of a batch in order of id, the row of each of their words, and the words."""
    batch = batch.take(pa.array(np.argsort(batch.column(0).to_numpy(), kind="stable")))
    rows = np.repeat(np.arange(batch.num_rows), pc.list_value_length(batch.column(1)).to_numpy(zero_copy_only=False))
    return batch.column(0).to_numpy(), rows, batch.column(1).flatten().dictionary_encode()


class _Chains:
    """What a span of units puts into the chains of one design: keys in order with counts, and ranks that are charged again."""

    def __init__(self) -> None:
        self.keys, self.held, self.again = np.zeros(0, np.int64), np.zeros((3, 0), np.int64), []

    def add(self, ids: np.ndarray, rows: np.ndarray, keys: np.ndarray) -> None:
        """Later units: ``keys`` of the words of each row."""
        both = np.sort(keys * len(ids) + rows)
        starts = np.flatnonzero(np.diff(both, prepend=-1))
        words, key, row = np.diff(starts, append=len(both)), both[starts] // len(ids), both[starts] % len(ids)
        heads = np.flatnonzero(np.diff(key, prepend=-1))
        n = np.diff(heads, append=len(key))
        made = np.stack([n, np.add.reduceat(words, heads) if len(heads) else n, ids[row[heads]]])
        at = np.searchsorted(self.keys, key[heads])
        known = np.append(self.keys, -1)[at] == key[heads]
        before = np.where(known, np.append(self.held[0], 0)[at], 0)
        rank = np.arange(len(key)) - np.repeat(heads, n) + np.repeat(before, n)
        more = words > 1
        self.again.append((key[more], rank[more], words[more] - 1))
        self.held[:2, at[known]] += made[:2, known]
        self.keys = np.append(self.keys, key[heads][~known])
        order = np.argsort(self.keys, kind="stable")
        self.keys, self.held = self.keys[order], np.concatenate([self.held, made[:, ~known]], axis=1)[:, order]

    def rows(self, design: int, bits: int, span: int) -> Iterator[pa.RecordBatch]:
        key, rank, more = (np.concatenate(x) for x in zip(*self.again, strict=True)) if self.again else (np.zeros(0, np.int64),) * 3
        order = np.argsort(key, kind="stable")
        key, rank, more = key[order], rank[order], more[order]
        for low in range(0, len(self.keys), 1 << 16):
            keys, held = self.keys[low : low + (1 << 16)], self.held[:, low : low + (1 << 16)]
            ends = np.append(np.searchsorted(key, keys), np.searchsorted(key, keys[-1], "right"))
            lists = [pa.ListArray.from_arrays(pa.array((ends - ends[0]).astype(np.int32)), pa.array(x[ends[0] : ends[-1]])) for x in (rank, more)]
            alike = [pa.array(np.full(len(keys), x, np.int32)) for x in (design, span)]
            yield pa.RecordBatch.from_arrays([alike[0], pa.array(keys >> bits), pa.array(keys & ((1 << bits) - 1)), alike[1], *map(pa.array, held), *lists], [*SPANS])


SPANS = {"design_id": "int", "slot": "long", "code": "long", "span": "int", "n": "long", "words": "long", "first": "long", "ranks": "array<long>", "more": "array<long>"}


def spans(units: DataFrame, grid: DataFrame) -> DataFrame:
    """Chains of the one- and two-level designs by spans of units, spans and units inside them in order.

    ``n`` units and ``words`` words of theirs reach the chain, ``first`` being the first.
    A unit that several words bring to a chain is in ``ranks`` (its place in the chain
    inside the span) with as many words as there are besides one (``more``). Each word
    of a batch is hashed once, whatever the number of designs, and words are counted
    before anything but the units themselves is shuffled.
    """
    designs = [(r["design_id"], r["slots"], r["code_bits"] if r["method"] == DOUBLE else 0) for r in grid.collect() if r["method"] != EXACT]  # a few rows
    schema = ", ".join(f"{c} {t}" for c, t in SPANS.items())
    if not designs:
        return units.sparkSession.createDataFrame([], schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [_Chains() for _ in designs]
        for batch in batches:
            ids, rows, words = _spelled(batch)
            sums = b"".join(hashlib.md5(w).digest()[:8] for w in words.dictionary.cast(pa.binary()).to_pylist())
            a, b = np.frombuffer(sums, ">u4").astype(np.int64).reshape(-1, 2)[words.indices.to_numpy()].T
            for chains, (_, slots, bits) in zip(held, designs, strict=True):
                chains.add(ids, rows, (a % slots << bits) + b % (1 << bits))
        for chains, (design, _, bits) in zip(held, designs, strict=True):
            yield from chains.rows(design, bits, TaskContext.get().partitionId())

    ordered = units.select("unit_id", "vocab").repartitionByRange("unit_id").sortWithinPartitions("unit_id")
    return ordered.mapInArrow(run, schema)


def word_counts(units: DataFrame) -> DataFrame:
    """``(word, n, first, at)``: units of each word, the first one, and its place among that one's words (in order of the text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, rows, words = _spelled(batch)
            codes, n = words.indices.to_numpy(), len(words.dictionary)
            where = np.zeros(n, np.int64)
            where[codes[::-1]] = np.arange(len(codes))[::-1]
            row = rows[where]
            at = where - np.searchsorted(rows, row) + 1
            yield pa.RecordBatch.from_arrays([words.dictionary, pa.array(np.bincount(codes, minlength=n)), pa.array(ids[row]), pa.array(at)], ["word", "n", "first", "at"])

    made = units.select("unit_id", "vocab").mapInArrow(run, "word string, n long, first long, at long")
    return made.groupBy("word").agg(F.sum("n").alias("n"), F.min("first").alias("first"), F.min_by("at", "first").alias("at"))


def structures(units: DataFrame, grid: DataFrame) -> dict[str, DataFrame]:
    """Chains and records of every design.

    ``single``: (design_id, slot, n, words, cap, chain); ``double``: (design_id, slot, code, n,
    words, cap, chain, record_no, inner_no); ``exact``: the same with the word and where it stands;
    ``inner``: (design_id, slot, inner) with the number of intermediate buckets;
    ``words``: (word, n, first, at); ``heads``: what the first two are made from, kept
    with ``spans``, ``words``, ``double`` and ``exact`` while their units are, since all are read several times.
    """
    sizes = F.broadcast(grid.select("design_id", "method", "cap", "rcap"))
    parts = hold_too(spans(units, grid))
    heads = parts.groupBy("design_id", "slot", "code").agg(F.sum("n").alias("n"), F.sum("words").alias("words"), F.min("first").alias("first")).join(sizes, "design_id")
    heads = hold_too(heads.withColumn("chain", F.ceil(F.col("n") / F.col("cap"))))
    single = heads.where(F.col("method") == SINGLE).select("design_id", "slot", "n", "words", "cap", "chain")
    number = F.row_number().over(Window.partitionBy("design_id", "slot").orderBy("first", "code")) - 1
    double = hold_too(heads.where(F.col("method") == DOUBLE).withColumn("record_no", number).withColumn("inner_no", F.floor(F.col("record_no") / F.col("rcap"))).drop("method"))

    words = hold_too(word_counts(units))
    exact = _keyed(words, grid.where(F.col("method") == EXACT))
    number = F.row_number().over(Window.partitionBy("design_id", "slot").orderBy("first", "at")) - 1
    exact = hold_too(exact.withColumn("record_no", number).withColumns({"inner_no": F.floor(F.col("record_no") / F.col("rcap")), "chain": F.ceil(F.col("n") / F.col("cap"))}))
    inner = double.select("design_id", "slot", "inner_no").unionByName(exact.select("design_id", "slot", "inner_no")).groupBy("design_id", "slot").agg((F.max("inner_no") + 1).alias("inner"))
    return {"spans": parts, "heads": heads, "single": single, "double": double, "exact": exact, "inner": inner, "words": words}


def search_reads(built: dict[str, DataFrame], queries: DataFrame, grid: DataFrame) -> DataFrame:
    """``(design_id, method, query_id, kind, reads, candidates)`` of every query under every design.

    ``reads`` are those of the index alone; ``candidates`` the units it returns.
    """
    asked = _keyed(queries.select("query_id", "word", "kind"), grid).select("design_id", "method", "query_id", "word", "kind", "slot", "code")
    zero = lambda c: F.coalesce(c, F.lit(0))
    one = asked.where(F.col("method") == SINGLE).join(built["single"].select("design_id", "slot", "n", "chain"), ["design_id", "slot"], "left")
    one = one.select("design_id", "method", "query_id", "kind", (1 + zero(F.col("chain"))).alias("reads"), zero(F.col("n")).alias("candidates"))

    two = asked.where(F.col("method") == DOUBLE).join(built["double"].select("design_id", "slot", "code", "n", "chain", "inner_no"), ["design_id", "slot", "code"], "left").join(built["inner"], ["design_id", "slot"], "left")
    walked = F.when(F.col("kind") == "miss", zero(F.col("inner"))).otherwise(F.col("inner_no") + 1)
    two = two.select("design_id", "method", "query_id", "kind", (1 + walked + zero(F.col("chain"))).alias("reads"), zero(F.col("n")).alias("candidates"))

    alike = asked.where(F.col("method") == EXACT).join(built["exact"].select("design_id", "slot", "code", F.col("word").alias("held"), "n", "chain", "record_no", "inner_no"), ["design_id", "slot", "code"], "left")
    own = F.when(F.col("held") == F.col("word"), F.col("record_no"))
    found = alike.groupBy("design_id", "method", "query_id", "kind", "slot").agg(
        F.max(own).alias("own"), F.max(F.when(F.col("held") == F.col("word"), F.col("inner_no"))).alias("inner_no"), F.max(F.when(F.col("held") == F.col("word"), F.col("chain"))).alias("chain"),
        F.max(F.when(F.col("held") == F.col("word"), F.col("n"))).alias("n"), F.sort_array(F.collect_list("record_no")).alias("tried"),
    )
    three = found.join(built["inner"], ["design_id", "slot"], "left")
    verified = F.when(F.col("own").isNull(), F.size("tried")).otherwise(F.size(F.filter("tried", lambda r: r <= F.col("own"))))
    walked = F.when(F.col("own").isNull(), zero(F.col("inner"))).otherwise(F.col("inner_no") + 1)
    three = three.select("design_id", "method", "query_id", "kind", (1 + walked + verified + zero(F.col("chain"))).alias("reads"), zero(F.col("n")).alias("candidates"))
    return one.unionByName(two).unionByName(three)


def false_drop(reads: DataFrame, actual: DataFrame, n_units: int) -> DataFrame:
    """``(design_id, method, kind, false_drop, reads, units)``: means over the queries of a kind.

    ``actual(query_id, df)`` says how many units hold each query's word.
    """
    both = reads.join(F.broadcast(actual), "query_id", "left").withColumn("df", F.coalesce("df", F.lit(0)))
    return both.groupBy("design_id", "method", "kind").agg(
        F.avg((F.col("candidates") - F.col("df")) / (n_units - F.col("df"))).alias("false_drop"), F.avg("reads").alias("reads"), F.avg("candidates").alias("units"),
    )


def footprint(built: dict[str, DataFrame], grid: DataFrame) -> DataFrame:
    """``(design_id, method, level, n_buckets, bytes)`` of the levels of every design."""
    head = grid.select("design_id", "method", F.lit("directory").alias("level"), F.col("slots").alias("n_buckets"), (F.col("slots") * F.col("pointer")).alias("bytes"))
    chains = built["single"].select("design_id", "chain").unionByName(built["double"].select("design_id", "chain")).unionByName(built["exact"].select("design_id", "chain"))
    posts = chains.groupBy("design_id").agg(F.sum("chain").cast("long").alias("n_buckets")).join(F.broadcast(grid), "design_id")
    posts = posts.select("design_id", "method", F.lit("postings").alias("level"), "n_buckets", (F.col("n_buckets") * F.col("posting_bucket")).alias("bytes"))
    inner = built["inner"].groupBy("design_id").agg(F.sum("inner").cast("long").alias("n_buckets")).join(F.broadcast(grid), "design_id")
    inner = inner.select("design_id", "method", F.lit("intermediate").alias("level"), "n_buckets", (F.col("n_buckets") * F.col("record_bucket")).alias("bytes"))
    return head.unionByName(posts).unionByName(inner)


def space(levels: DataFrame, grid: DataFrame) -> DataFrame:
    """``(design_id, method, space_pages)``: directory in whole pages, buckets as they are."""
    page = levels.join(F.broadcast(grid.select("design_id", "page")), "design_id")
    pages = F.when(F.col("level") == "directory", F.ceil(F.col("bytes") / F.col("page"))).otherwise(F.col("bytes") / F.col("page"))
    return page.groupBy("design_id", "method").agg(F.sum(pages).alias("space_pages"))


def _walked(n: Column, cap: Column) -> Column:
    """Buckets that ``n`` pointers in turn find before them in a chain."""
    whole, rest = F.floor((n - 1) / cap), F.pmod(n - 1, cap)
    return cap * whole * (whole + 1) / 2 + rest * (whole + 1)


def insertions(built: dict[str, DataFrame], grid: DataFrame, n_units: int) -> DataFrame:
    """``(design_id, method, as_was, final)``: accesses an arriving unit needs, averaged over all units.

    Each distinct word reads the directory, the intermediate buckets up to its record's
    (and, for exact words, the word that the record points to) and its chain, and writes
    once. ``final`` charges the chain as it is in the end; ``as_was`` as long as it was
    when the unit arrived, units arriving in order: that is a sum over the places of a
    chain, whatever units are there, and only words that share a chain with another word
    of their unit are ranked (inside a span, after what earlier spans hold).
    """
    c, chain = F.col, ["design_id", "slot", "code"]
    earlier = Window.partitionBy(*chain).orderBy("span").rowsBetween(Window.unboundedPreceding, -1)
    placed = built["spans"].select("design_id", "ranks", "more", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("before")).where(F.size("ranks") > 0)
    placed = placed.join(F.broadcast(grid.select("design_id", "cap")), "design_id")
    again = F.aggregate(F.zip_with("ranks", "more", lambda r, m: F.ceil((c("before") + r) / c("cap")) * m), F.lit(0).cast("long"), lambda s, x: s + x)
    again = placed.groupBy("design_id").agg(F.sum(again).alias("again"))
    ends = built["single"].select("design_id", "n", "words", "cap", "chain", F.lit(2).cast("long").alias("fixed"))
    ends = ends.unionByName(built["double"].select("design_id", "n", "words", "cap", "chain", (3 + c("inner_no")).alias("fixed")))
    ends = ends.groupBy("design_id").agg(F.sum(c("words") * c("fixed") + _walked(c("n"), c("cap"))).alias("once"), (F.sum(c("words") * (c("fixed") + c("chain"))) / n_units).alias("final"))
    ends = ends.join(again, "design_id", "left").select("design_id", ((c("once") + F.coalesce("again", F.lit(0))) / n_units).alias("as_was"), "final")
    exact = built["exact"].groupBy("design_id").agg(
        (F.sum(c("n") * (4 + c("inner_no")) + _walked(c("n"), c("cap"))) / n_units).alias("as_was"), (F.sum(c("n") * (4 + c("inner_no") + c("chain"))) / n_units).alias("final"),
    )
    return F.broadcast(grid.select("design_id", "method")).join(ends.unionByName(exact), "design_id").select("design_id", "method", "as_was", "final")


def relative_error(model: DataFrame, measured: DataFrame) -> DataFrame:
    """``(method, measure, model, measured, error)`` from two frames of ``(design_id, method, measure, value)``."""
    both = model.select("design_id", "method", "measure", F.col("value").alias("model")).join(measured.select("design_id", "measure", F.col("value").alias("measured")), ["design_id", "measure"])
    return both.withColumn("error", F.when(F.col("measured") == 0, F.when(F.col("model") == 0, 0.0)).otherwise(F.abs(F.col("model") - F.col("measured")) / F.col("measured")))
