"""Indexes on disk that are only ever appended to: postings, slices, and records of words.

Each generation writes new files under its own number and then a manifest row; readers
take the generations whose manifest they see, so they need no lock, and a generation
without a manifest row (a writer that died) is invisible. Files are partitioned by a
range of slots and sorted by slot within, so a search for a word reads a few row groups.

Full buckets are sealed: their files are never written again. A chain's last, not
yet full bucket (empty if the one before has just been filled) is kept in a small
``hot`` dataset (the rewritable medium), one version a generation; when new pointers
fill it, the full bucket moves to the sealed files of the generation that filled it.
New pointers are numbered in two levels, so the chain that gets most isn't one task, and
only chains that get some meet the hot buckets of theirs.

Slices keep the same discipline with segments of units in place of buckets: a segment
that no later unit can reach is sealed, the last one is hot. Records of words are appended
a generation at a time: a word that has one is found by following its pointer to the text.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from slicetext.functions import bitmaps, hashing
from slicetext.operators import postings, signatures
from slicetext.plans.design import Design

POSTING = "slot long, code long, bucket_no long, ptrs array<long>"
MANIFEST = "generation long, n_units long, committed_at timestamp"


@dataclass(frozen=True)
class Generations:
    """A folder of generations: what is committed, and where a level of one lies."""

    spark: SparkSession
    folder: str
    design: Design
    ranges: int = 16

    def _at(self, level: str, generation: int | None = None) -> str:
        return f"{self.folder}/{level}" + ("" if generation is None else f"/generation={generation}")

    def _exists(self, path: str) -> bool:
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(p)

    def manifest(self) -> DataFrame:
        """``(generation, n_units, committed_at)`` of what readers may see."""
        if not self._exists(self._at("manifest")):
            return self.spark.createDataFrame([], MANIFEST)
        return self.spark.read.schema(MANIFEST).parquet(self._at("manifest"))

    def latest(self) -> int:
        """The newest committed generation, or -1."""
        found = self.manifest().agg(F.max("generation")).first()[0]
        return -1 if found is None else found

    def n_units(self, snapshot: int) -> int:
        """Units up to a generation."""
        return self.manifest().where(F.col("generation") <= snapshot).agg(F.coalesce(F.sum("n_units"), F.lit(0))).first()[0]

    def _read(self, level: str, schema: str, snapshot: int) -> DataFrame:
        """All generations of a level up to one."""
        if snapshot < 0 or not self._exists(self._at(level)):
            return self.spark.createDataFrame([], schema + ", generation long")
        seen = self.spark.read.option("basePath", self._at(level)).schema(schema + ", generation long").parquet(self._at(level))
        return seen.where(F.col("generation") <= snapshot)

    def _commit(self, generation: int, n_units: int) -> int:
        row = self.spark.createDataFrame([(generation, n_units)], "generation long, n_units long").withColumn("committed_at", F.current_timestamp())
        row.coalesce(1).write.mode("append").parquet(self._at("manifest"))
        return generation


@dataclass(frozen=True)
class Store(Generations):
    """Postings of the one-level (code 0) or two-level method under a folder."""

    def _slot_range(self) -> F.Column:
        return F.floor(F.col("slot") * self.ranges / self.design.slots).cast("int").alias("slot_range")

    def hot(self, snapshot: int) -> DataFrame:
        """Partly filled last buckets as of a generation."""
        if snapshot < 0:
            return self.spark.createDataFrame([], POSTING)
        return self.spark.read.schema(POSTING).parquet(self._at("hot", snapshot))

    def sealed(self, snapshot: int) -> DataFrame:
        """Full buckets of all generations up to one."""
        if snapshot < 0:
            return self.spark.createDataFrame([], POSTING + ", slot_range int, generation long")
        seen = self.spark.read.option("basePath", self._at("sealed")).schema(POSTING + ", generation long, slot_range int").parquet(self._at("sealed"))
        return seen.where(F.col("generation") <= snapshot)

    def postings(self, snapshot: int | None = None) -> DataFrame:
        """All buckets that a reader pinned to a generation sees."""
        at = self.latest() if snapshot is None else snapshot
        columns = ["slot", "code", "bucket_no", "ptrs"]
        return self.sealed(at).select(columns).unionByName(self.hot(at).where(F.size("ptrs") > 0).select(columns))

    def append(self, pairs: DataFrame, n_units: int, generation: int | None = None) -> int:
        """Add ``pairs(slot, code, unit_id)`` of new units as one generation.

        New pointers first fill a chain's hot bucket; only chains that got pointers and
        their hot buckets are touched. Writing a generation that is already committed
        does nothing, so a replayed batch is harmless.
        """
        last = self.latest()
        generation = last + 1 if generation is None else generation
        if generation <= last:
            return last
        cap = self.design.bucket_capacity
        chain = ["slot", "code"]
        tails = self.hot(last)
        span = F.floor(F.col("unit_id") / postings.RANGE)
        sums = pairs.groupBy(*chain, span.alias("span")).agg(F.count("*").alias("n"))
        earlier = Window.partitionBy(*chain).orderBy("span").rowsBetween(Window.unboundedPreceding, -1)
        got = Window.partitionBy(*chain)
        sums = sums.select(*chain, "span", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("before"), F.sum("n").over(got).alias("more"))
        filled = sums.join(tails.select(*chain, F.col("bucket_no").alias("tail"), F.size("ptrs").alias("fill")), chain, "left")
        filled = filled.select(*chain, "span", "before", "more", F.coalesce(F.col("tail") * cap + F.col("fill"), F.lit(0)).alias("old"))
        rank = F.row_number().over(Window.partitionBy(*chain, "span").orderBy("unit_id")) - 1
        placed = pairs.withColumn("span", span).withColumn("rank", rank).join(filled, [*chain, "span"])
        placed = placed.select(*chain, "unit_id", F.floor((F.col("old") + F.col("before") + F.col("rank")) / cap).alias("bucket_no"), F.floor((F.col("old") + F.col("more")) / cap).alias("last_no"))
        touched = sums.select(*chain, "more").distinct()
        kept = tails.join(touched, chain, "left_anti")
        old = tails.join(touched, chain).select(*chain, F.explode("ptrs").alias("unit_id"), "bucket_no", F.floor((F.col("bucket_no") * cap + F.size("ptrs") + F.col("more")) / cap).alias("last_no"))
        full = placed.unionByName(old).groupBy(*chain, "bucket_no", "last_no").agg(F.sort_array(F.collect_list("unit_id")).alias("ptrs"))
        full.where(F.size("ptrs") == cap).drop("last_no").select("*", self._slot_range()).repartition("slot_range").sortWithinPartitions("slot_range", "slot", "code").write.mode("overwrite").partitionBy("slot_range").parquet(self._at("sealed", generation))
        empty = F.array().cast("array<long>")
        partly = full.where(F.size("ptrs") < cap).select(*chain, "bucket_no", "ptrs")
        ended = filled.select(*chain, F.floor((F.col("old") + F.col("more")) / cap).alias("bucket_no"), F.pmod(F.col("old") + F.col("more"), F.lit(cap)).alias("left")).distinct().where("left = 0")
        tail = kept.select(*chain, "bucket_no", "ptrs").unionByName(partly).unionByName(ended.select(*chain, "bucket_no", empty.alias("ptrs")))
        tail.sortWithinPartitions("slot").write.mode("overwrite").parquet(self._at("hot", generation))
        return self._commit(generation, n_units)

    def search(self, word: str, snapshot: int | None = None, code_bits: int | None = None) -> DataFrame:
        """``(unit_id)`` for one word: slot and code are literals, so only their range and row groups are read."""
        bits = self.design.code_bits if code_bits is None else code_bits
        slot = hashing.slot(F.lit(word), self.design.slots)
        at = self.latest() if snapshot is None else snapshot
        same = (F.col("slot") == slot) & (F.col("code") == (hashing.code(F.lit(word), bits) if bits else F.lit(0)))
        full = self.sealed(at).where(same & (F.col("slot_range") == F.floor(slot * self.ranges / self.design.slots).cast("int")))
        return full.select("ptrs").unionByName(self.hot(at).where(same).select("ptrs")).select(F.explode("ptrs").alias("unit_id"))


SLICE, POINTER = "slice int, segment long, bits binary", "seq long, unit_id long"


@dataclass(frozen=True)
class SliceStore(Generations):
    """Plain bit slices under a folder: sealed segments, the hot last one, and the pointer table.

    Units get sequence numbers in the order of arrival. A segment's bitmaps are written
    for good once all its units are there; those of the last, partly filled segment are
    rewritten in the hot dataset by the generation that adds to it. Reading pages that
    were set aside for a slice is what ``signatures.preallocation`` sizes.
    """

    def sealed(self, snapshot: int) -> DataFrame:
        return self._read("sealed", SLICE, snapshot).drop("generation")

    def hot(self, snapshot: int) -> DataFrame:
        return self.spark.createDataFrame([], SLICE) if snapshot < 0 else self.spark.read.schema(SLICE).parquet(self._at("hot", snapshot))

    def slices(self, snapshot: int | None = None) -> DataFrame:
        """``(slice, segment, bits)`` that a reader pinned to a generation sees."""
        at = self.latest() if snapshot is None else snapshot
        return self.sealed(at).unionByName(self.hot(at))

    def pointers(self, snapshot: int | None = None) -> DataFrame:
        return self._read("pointers", POINTER, self.latest() if snapshot is None else snapshot).drop("generation")

    def append(self, units: DataFrame, generation: int | None = None) -> int:
        """Add new ``units(unit_id, vocab)`` as one generation; one that is committed is left as it is."""
        last = self.latest()
        generation = last + 1 if generation is None else generation
        if generation <= last:
            return last
        before = self.n_units(last)
        numbered = signatures.numbered(units.select("unit_id", "vocab")).withColumn("seq", F.col("seq") + before)
        numbered.select("seq", "unit_id").write.mode("overwrite").parquet(self._at("pointers", generation))
        n = self.spark.read.parquet(self._at("pointers", generation)).count()
        whole = (before + n) // bitmaps.SEGMENT  # segments from 1 on that no later unit reaches
        made = signatures.slices(numbered, self.design).unionByName(self.hot(last))
        made = made.groupBy("slice", "segment").agg(F.bitmap_or_agg("bits").alias("bits"))
        made.where(F.col("segment") <= whole).sortWithinPartitions("slice", "segment").write.mode("overwrite").parquet(self._at("sealed", generation))
        made.where(F.col("segment") > whole).sortWithinPartitions("slice").write.mode("overwrite").parquet(self._at("hot", generation))
        return self._commit(generation, n)

    def search(self, queries: DataFrame, snapshot: int | None = None) -> DataFrame:
        """``(query_id, unit_id)`` candidates of ``queries(query_id, word)``."""
        return signatures.slice_search(self.slices(snapshot), self.pointers(snapshot), queries, self.design)


RECORD, TEXT = "slot long, code long, record_no long, at_unit long, at_ordinal long", "unit_id long, words array<string>"


@dataclass(frozen=True)
class WordStore(Generations):
    """The method without false drops under a folder: records of words, their chains, and the text.

    A record is a code and a pointer to where its word first stands, so which words have
    one is read from the text; chains are kept by a :class:`Store` of slot and record
    number. Records of new words follow those of their slot, in order of first place.
    """

    def chains(self) -> Store:
        return Store(self.spark, self._at("chains"), self.design, self.ranges)

    def records(self, snapshot: int | None = None) -> DataFrame:
        """``(slot, code, record_no, at_unit, at_ordinal, ibucket_no)``: the intermediate level."""
        found = self._read("records", RECORD, self.latest() if snapshot is None else snapshot).drop("generation")
        return found.withColumn("ibucket_no", F.floor(F.col("record_no") / self.design.records_capacity(True)))

    def text(self, snapshot: int | None = None) -> DataFrame:
        return self._read("text", TEXT, self.latest() if snapshot is None else snapshot).drop("generation")

    def append(self, units: DataFrame, generation: int | None = None) -> int:
        """Add new ``units(unit_id, words, vocab)``: their text, records of words that have none, pointers under all."""
        last = self.latest()
        generation = last + 1 if generation is None else generation
        if generation <= last:
            return last
        units.select("unit_id", "words").write.mode("overwrite").parquet(self._at("text", generation))
        n = self.spark.read.parquet(self._at("text", generation)).count()
        known = self.records(last).join(self.text(last).withColumnRenamed("unit_id", "at_unit"), "at_unit").select("slot", "code", "record_no", F.element_at("words", F.col("at_ordinal").cast("int")).alias("word"))
        fresh = postings.word_records(units, self.design).join(known.select("word"), "word", "left_anti")
        rank = F.row_number().over(Window.partitionBy("slot").orderBy("record_no")) - 1
        counts = known.groupBy("slot").agg(F.count("*").alias("n"))
        fresh = fresh.withColumn("rank", rank).join(counts, "slot", "left").withColumn("record_no", F.coalesce("n", F.lit(0)) + F.col("rank"))
        fresh.select("slot", "code", "record_no", "at_unit", "at_ordinal").sortWithinPartitions("slot", "code").write.mode("overwrite").parquet(self._at("records", generation))
        numbers = known.select("word", "record_no").unionByName(fresh.select("word", "record_no"))
        pairs = postings.word_pairs(units, self.design).join(numbers, "word").select("slot", F.col("record_no").alias("code"), "unit_id")
        self.chains().append(pairs, n, generation)
        return self._commit(generation, n)

    def search(self, queries: DataFrame, snapshot: int | None = None) -> DataFrame:
        """``(query_id, unit_id)`` of ``queries(query_id, word)``, none of them false."""
        at = self.latest() if snapshot is None else snapshot
        stored = self.chains().postings(at).withColumnRenamed("code", "record_no").withColumnRenamed("slot", "s")
        hits = postings.exact_matches(self.records(at), self.text(at), queries, self.design).where("is_match").select("query_id", "slot", "record_no")
        return stored.join(F.broadcast(hits), (F.col("s") == F.col("slot")) & (stored["record_no"] == hits["record_no"])).select("query_id", F.explode("ptrs").alias("unit_id"))


@dataclass(frozen=True)
class CodeStore(Generations):
    """The two-level method under a folder: the intermediate level, appended, beside a :class:`Store` of its chains."""

    def chains(self) -> Store:
        return Store(self.spark, self._at("chains"), self.design, self.ranges)

    def records(self, snapshot: int | None = None) -> DataFrame:
        """``(slot, code, record_no, ibucket_no)``: a record keeps its number; new ones follow those of their slot."""
        found = self._read("records", "slot long, code long, record_no long", self.latest() if snapshot is None else snapshot).drop("generation")
        return found.withColumn("ibucket_no", F.floor(F.col("record_no") / self.design.records_capacity()))

    def append(self, pairs: DataFrame, n_units: int, generation: int | None = None) -> int:
        """Add ``pairs(slot, code, unit_id)`` of new units."""
        last = self.latest()
        generation = last + 1 if generation is None else generation
        if generation <= last:
            return last
        known = self.records(last)
        fresh = postings.numbered_codes(pairs).join(known.select("slot", "code"), ["slot", "code"], "left_anti")
        rank = F.row_number().over(Window.partitionBy("slot").orderBy("record_no")) - 1
        counts = known.groupBy("slot").agg(F.count("*").alias("n"))
        fresh = fresh.withColumn("rank", rank).join(counts, "slot", "left").select("slot", "code", (F.coalesce("n", F.lit(0)) + F.col("rank")).alias("record_no"))
        fresh.sortWithinPartitions("slot", "code").write.mode("overwrite").parquet(self._at("records", generation))
        self.chains().append(pairs, n_units, generation)
        return self._commit(generation, n_units)

    def search(self, word: str, snapshot: int | None = None) -> DataFrame:
        return self.chains().search(word, self.latest() if snapshot is None else snapshot)
