"""Text preparation: words, the stop list, units (whole texts or logical blocks), addresses.

A unit is what an index points at. Splitting, stop-word removal and de-duplication all
happen inside the row, before anything is exploded, so only the stop list (one counting
shuffle) and byte addresses (a prefix sum) need an exchange.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Runs of anything but letters and numbers separate words.
SEPARATOR = r"[^\p{L}\p{N}]+"
STOP_WORDS = 150
BLOCK_WORDS = 157
BLOCK_DISTINCT = 58
#: Block numbers per document in a unit id.
BLOCKS = 1 << 20
PAGE = 1024


def words_of(text: Column) -> Column:
    """The words of a text in order."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), SEPARATOR), lambda w: w != "")


def spread(docs: DataFrame) -> DataFrame:
    """``docs`` over as many partitions as there are cores, where they come in fewer (a table of a file or two)."""
    cores = docs.sparkSession.sparkContext.defaultParallelism
    return docs.repartition(cores) if docs.rdd.getNumPartitions() < cores else docs


def tokenize(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    return docs.select(F.col(key).alias("doc_id"), words_of(F.col(text)).alias("words"))


def term_counts(tokens: DataFrame) -> DataFrame:
    """``(word, tf)`` over the collection."""
    return tokens.select(F.explode("words").alias("word")).groupBy("word").agg(F.count("*").alias("tf"))


def stop_words(tokens: DataFrame, k: int = STOP_WORDS) -> DataFrame:
    """The ``k`` most frequent words of the collection, ties by word."""
    return term_counts(tokens).orderBy(F.desc("tf"), "word").limit(k)


def stop_list(tokens: DataFrame, k: int = STOP_WORDS) -> list[str]:
    """The stop list on the driver: ``k`` words, whatever the collection."""
    return [r["word"] for r in stop_words(tokens, k).collect()]


def drop_common(words: Column, stops: list[str]) -> Column:
    """The distinct words of an array that aren't stop words, as a set fixed in the plan."""
    return F.array_except(words, F.array(*map(F.lit, stops)).cast("array<string>"))


def vocabulary(tokens: DataFrame, stops: list[str]) -> DataFrame:
    """The different non-common words of a collection, whatever its units: only words are held and shuffled."""
    return tokens.select(F.explode(drop_common(F.col("words"), stops)).alias("word")).distinct()


def whole(tokens: DataFrame) -> DataFrame:
    """One unit a document: what any method with one bit a word allows."""
    return tokens.select(F.col("doc_id").alias("unit_id"), "doc_id", F.lit(0).alias("block_no"), "words")


def unit_id(doc: Column, block: Column) -> Column:
    """The id of a block of a document; more blocks than ids are set aside for are an error, not another document's."""
    return F.when(block < BLOCKS, doc * BLOCKS + block).otherwise(F.raise_error(F.lit(f"a document has more than {BLOCKS} blocks")).cast("long"))


def blocks_by_words(tokens: DataFrame, width: int = BLOCK_WORDS) -> DataFrame:
    """Logical blocks of ``width`` words; a document without words has none."""
    starts = F.sequence(F.lit(0), F.size("words") - 1, F.lit(width))
    cut = tokens.where(F.size("words") > 0).select("doc_id", F.posexplode(F.transform(starts, lambda s: F.slice(F.col("words"), s + 1, width))).alias("block_no", "words"))
    return cut.select(unit_id(F.col("doc_id"), F.col("block_no")).alias("unit_id"), "doc_id", "block_no", "words")


def blocks_by_distinct(tokens: DataFrame, stops: list[str], distinct: int = BLOCK_DISTINCT) -> DataFrame:
    """Logical blocks that end before the word that would be their ``distinct + 1``-th non-common one.

    Where a block ends depends on all before it, so a document is cut by one scan of its
    words; documents are independent and stay where they are.
    """
    common = frozenset(stops)

    def cut(words: list[str]) -> list[list[str]]:
        out, seen = [], set()
        for word in words:
            if word not in common and word not in seen:
                if len(seen) == distinct:
                    out.append([])
                    seen = set()
                seen.add(word)
            if not out:
                out.append([])
            out[-1].append(word)
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(d, i, block) for d, words in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for i, block in enumerate(cut(words or []))]
            ids, numbers, blocks = ([r[i] for r in rows] for i in range(3))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(numbers, pa.int32()), pa.array(blocks, pa.list_(pa.string()))], ["doc_id", "block_no", "words"])

    made = tokens.select(F.col("doc_id").cast("long"), "words").mapInArrow(run, "doc_id long, block_no int, words array<string>")
    return made.select(unit_id(F.col("doc_id"), F.col("block_no")).alias("unit_id"), "doc_id", "block_no", "words")


def unit_vocab(units: DataFrame, stops: list[str]) -> DataFrame:
    """``units`` with their distinct non-common words and how many distinct words they have at all."""
    return units.select("unit_id", "doc_id", "block_no", "words", drop_common(F.col("words"), stops).alias("vocab"), F.size(F.array_distinct("words")).alias("n_distinct"))


def byte_length(words: Column) -> Column:
    """Bytes of a unit stored as its words, each followed by one separator."""
    return F.octet_length(F.array_join(words, " ")) + 1


def text_file(units: DataFrame, page: int = PAGE, parts: int = 64) -> DataFrame:
    """``(unit_id, byte_off, byte_len, page_first, n_pages)`` of the append-only text file in unit order.

    A two-level prefix sum: lengths are summed per range of ids, ranges are summed up
    (``parts`` rows), and only then units inside a range. Ranges are cut at equal
    numbers of ids between the smallest and the largest.
    """
    sized = units.select("unit_id", byte_length(F.col("words")).cast("long").alias("byte_len"))
    ends = units.agg(F.min("unit_id").alias("low"), F.max("unit_id").alias("high"))
    part = F.floor((F.col("unit_id") - F.col("low")) * F.lit(parts) / (F.col("high") - F.col("low") + 1)).cast("int")
    ranged = sized.crossJoin(F.broadcast(ends)).select("unit_id", "byte_len", part.alias("part"))  # one row
    totals = ranged.groupBy("part").agg(F.sum("byte_len").alias("bytes"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # at most `parts` rows
    offsets = totals.select("part", F.coalesce(F.sum("bytes").over(before), F.lit(0)).alias("base"))
    within = Window.partitionBy("part").orderBy("unit_id").rowsBetween(Window.unboundedPreceding, -1)
    placed = ranged.join(F.broadcast(offsets), "part").select("unit_id", "byte_len", (F.col("base") + F.coalesce(F.sum("byte_len").over(within), F.lit(0))).alias("byte_off"))
    first, last = F.floor(F.col("byte_off") / page), F.floor((F.col("byte_off") + F.col("byte_len") - 1) / page)
    return placed.select("unit_id", "byte_off", "byte_len", first.alias("page_first"), (last - first + 1).alias("n_pages"))


def describe(vocab: DataFrame) -> DataFrame:
    """One row: the collection's parameters N, L, D, D', N_w, V, posting pairs and mean units a word."""
    per_unit = vocab.agg(
        F.count("*").alias("n_units"), F.avg(byte_length(F.col("words"))).alias("mean_bytes"), F.sum(byte_length(F.col("words"))).cast("long").alias("text_bytes"),
        F.avg(F.size("vocab")).alias("mean_vocab"), F.avg("n_distinct").alias("mean_distinct"), F.sum(F.size("words")).cast("long").alias("n_words"), F.sum(F.size("vocab")).cast("long").alias("pairs"),
    )
    size = vocab.select(F.explode("vocab").alias("word")).agg(F.count_distinct("word").alias("vocabulary"))
    both = per_unit.crossJoin(size)  # one row each
    return both.withColumn("mean_units", F.col("pairs") / F.col("vocabulary"))


def describe_roughly(vocab: DataFrame) -> DataFrame:
    """The same where V needn't be exact: a sketch instead of a distinct count, mergeable across appends."""
    words = vocab.select(F.explode("vocab").alias("word"))
    return words.agg(F.hll_sketch_estimate(F.hll_sketch_agg("word", F.lit(14))).alias("vocabulary"), F.count("*").alias("pairs"))
