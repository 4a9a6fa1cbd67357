"""What several operators share: reading, cutting lineage, linking, numbering."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator
from functools import wraps

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slicetext.sources.shared import shared_folder

#: Rows of a batch between the JVM and its Python workers, and the setting that holds it.
BATCH, BATCH_SETTING = 2048, "spark.sql.execution.arrow.maxRecordsPerBatch"

#: What each operator keeps in a Python worker between tasks, as ways to let go of it.
_kept: dict[str, Callable[[], None]] = {}


def keeps(owner: str, forget: Callable[[], None]) -> None:
    """Name the way to let go of what ``owner`` keeps in this worker."""
    _kept[owner] = forget


def begins(owner: str) -> None:
    """``owner`` starts a task: what other operators kept in this worker goes, and freed memory is given back."""
    others = [name for name in _kept if name != owner]
    for name in others:
        _kept.pop(name)()
    if others:
        gc.collect()
        give_back()


def give_back() -> None:
    """Hand memory that this process has freed back to the system."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not every C library has it
        pass


def freed(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """``run`` of a Python worker, after which the worker gives back what the task has freed."""

    @wraps(run)
    def inner(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            give_back()

    return inner


def small_batches(spark: SparkSession) -> None:
    """From now on at most ``BATCH`` rows of this session go to a Python worker at once.

    Each batch is held by the JVM outside its heap and by the worker, on the way there and
    back; with whole texts Spark's own number of rows makes that a task's whole share. No
    result depends on it, and a smaller number that was set stays.
    """
    if not 0 < int(spark.conf.get(BATCH_SETTING)) <= BATCH:
        spark.conf.set(BATCH_SETTING, str(BATCH))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def settle(df: DataFrame) -> DataFrame:
    """``df`` computed once and written to the checkpoint folder that the cluster shares.

    Later stages read the written copy, so a lost executor costs a reread and no
    recomputation. The folder is the session's; one is made only in a local session without one.
    """
    context = df.sparkSession.sparkContext
    if not context.getCheckpointDir():
        context.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint()


def tidy(spark: SparkSession) -> None:
    """Let the cleaner remove shuffles and settled copies that nothing refers to any more.

    Spark does so only after the driver's memory is next collected, which on a driver
    with little to do comes long after the disks are full. No result depends on it.
    """
    gc.collect()
    give_back()
    spark.sparkContext._jvm.System.gc()


def components(edges: DataFrame) -> DataFrame:
    """Connected components of ``edges(u, v)``: ``(node, root)`` for every node with an edge.

    ``root`` is the smallest node of its component. Alternating star contraction: in a
    large-star round every node hands its larger neighbours to its smallest one, in a
    small-star round it hands over its smaller ones. Only edges move, each round
    aggregates with map-side combining, and each is written down before the next, so
    nothing is collected and no lineage grows.
    """
    now = settle(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    mark = None
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").unionByName(least.select("u", F.col("m").alias("v")))
        now = settle(small.distinct())
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if seen == mark:
            break
        mark = seen
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
