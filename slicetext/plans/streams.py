"""Searching while inserting, as a named query."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from slicetext.functions import hashing
from slicetext.plans import sqltext
from slicetext.plans.archive import Archive
from slicetext.plans.design import Design
from slicetext.plans.experiments import ORACLES, QUERIES, U, query
from slicetext.sources import readers
from slicetext.sources.shared import shared_folder
from slicetext.sources.store import Store
from slicetext.streaming import ingest

DESIGN = Design(slots=4096, code_bits=0)
BATCHES = 4


@query(f"""WITH {U}, w AS (SELECT word, row_number() OVER (ORDER BY count(*) DESC, word) AS r FROM vw GROUP BY word QUALIFY r <= 20),
s AS (SELECT w.word, v.unit_id, (v.unit_id // 1048576) % {BATCHES} AS g FROM w JOIN vw v ON {sqltext.slot('w.word', DESIGN.slots)} = {sqltext.slot('v.word', DESIGN.slots)})
SELECT CAST(g.g AS BIGINT) AS snapshot, s.word, count(DISTINCT s.unit_id) AS candidates FROM s, (SELECT unnest(range(0, {BATCHES})) AS g) g WHERE s.g <= g.g GROUP BY ALL""")
def stream_snapshots(spark, sf_dir):
    """Documents arrive in four files; each snapshot answers as an index of what had arrived.

    Readers are pinned to a generation while later ones are there already.
    """
    root = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    archive = Archive.of(spark, sf_dir)
    store = Store(spark, f"{root}/index", DESIGN)
    for batch in range(BATCHES):
        docs.where(F.col("doc_id") % BATCHES == batch).coalesce(1).write.parquet(f"{root}/in/{batch}")
        stream = readers.arriving(spark, f"{root}/in/*", per_batch=100)
        ingest.insert(stream, store, archive.stops, f"{root}/progress").awaitTermination()
    df = archive.units.select(F.explode("vocab").alias("word")).groupBy("word").agg(F.count("*").alias("df"))
    asked = df.orderBy(F.desc("df"), "word").limit(20).select("word", hashing.slot(F.col("word"), DESIGN.slots).alias("slot"))
    found = None
    for snapshot in range(BATCHES):
        one = store.postings(snapshot).join(F.broadcast(asked), "slot").select(F.lit(snapshot).cast("long").alias("snapshot"), "word", F.explode("ptrs").alias("unit_id"))
        found = one if found is None else found.unionByName(one)
    return found.groupBy("snapshot", "word").agg(F.count("*").alias("candidates"))


__all__ = ["ORACLES", "QUERIES"]
