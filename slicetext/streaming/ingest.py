"""Continuous insertion: a stream of documents appended to a stored index."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from slicetext.functions import text
from slicetext.operators import postings
from slicetext.sources.store import Store


def unit_pairs(docs: DataFrame, store: Store, stops: list[str], width: int | None = text.BLOCK_WORDS) -> tuple[DataFrame, DataFrame]:
    """Units of some documents and their ``(slot, code, unit_id)``."""
    tokens = text.tokenize(docs)
    units = text.unit_vocab(text.blocks_by_words(tokens, width) if width else text.whole(tokens), stops)
    if store.design.code_bits:
        return units, postings.double_pairs(units, store.design)
    return units, postings.single_pairs(units, store.design).select("slot", F.lit(0).cast("long").alias("code"), "unit_id")


def insert(stream: DataFrame, store: Store, stops: list[str], checkpoint: str, width: int | None = text.BLOCK_WORDS) -> StreamingQuery:
    """Append each micro-batch as the generation of its batch number.

    A batch that is replayed after a failure has the number that it had, and the store
    ignores numbers that are committed: each document is inserted once.
    """

    def add(batch: DataFrame, number: int) -> None:
        batch = batch.persist()  # counted and indexed
        try:
            units, pairs = unit_pairs(batch, store, stops, width)
            store.append(pairs, units.count(), number)
        finally:
            batch.unpersist()

    return stream.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def tail_places(pairs: DataFrame, capacity: int) -> DataFrame:
    """``(slot, unit_id, bucket_no, place)`` for a stream of pointers, from state alone.

    A chain's state is how many pointers it has, so an arriving pointer knows its bucket
    without the index being read.
    """

    def place(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        (n,) = state.get if state.exists else (0,)
        for batch in batches:
            units = batch.sort_values("unit_id")["unit_id"].to_numpy()
            at = range(n, n + len(units))
            yield pd.DataFrame({"slot": [key[0]] * len(units), "unit_id": units, "bucket_no": [i // capacity for i in at], "place": [i % capacity for i in at]})
            n += len(units)
        state.update((n,))

    return pairs.groupBy("slot").applyInPandasWithState(place, "slot long, unit_id long, bucket_no long, place long", "n long", "append", GroupStateTimeout.NoTimeout)


def resent(stream: DataFrame, within: str = "1 hour") -> DataFrame:
    """A stream with ``doc_id`` and ``ts`` without documents sent again inside the watermark."""
    return stream.withWatermark("ts", within).dropDuplicatesWithinWatermark(["doc_id"])


def rates(events: DataFrame, late: str = "10 minutes", every: str = "1 hour", slide: str | None = None) -> DataFrame:
    """``(start, event_type, n_events, total)`` in tumbling (or sliding) windows; later events than ``late`` are dropped."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    window = F.window("ts", every, slide) if slide else F.window("ts", every)
    return timed.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n_events"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n_events", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """``(user_id, start, n_events)`` of sessions that ``gap`` of silence ends."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return timed.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n_events")).select("user_id", F.col("w.start").alias("start"), "n_events")


def inside_commits(events: DataFrame, commits: DataFrame, within: str = "INTERVAL 10 MINUTES", late: str = "10 minutes") -> DataFrame:
    """Stream-stream interval join: events at most ``within`` after a commit ``(generation, committed_at)``."""
    one = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    two = commits.withWatermark("committed_at", late)
    return one.join(two, F.expr(f"ts >= committed_at AND ts < committed_at + {within}"))
