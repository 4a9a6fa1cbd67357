"""Appending without rewriting, snapshots, streams, readers and the data source."""

import hashlib
from pathlib import Path

from pyspark.sql import functions as F

from slicetext.functions import text
from slicetext.operators import baselines, postings, signatures
from slicetext.plans.archive import Archive
from slicetext.plans.design import Design
from slicetext.sources import readers
from slicetext.sources.indexsource import IndexSource
from slicetext.sources.store import CodeStore, SliceStore, Store, WordStore
from slicetext.streaming import ingest

DESIGN = Design(slots=512, code_bits=0)


def prints(folder):
    return {str(p.relative_to(folder)): hashlib.md5(p.read_bytes()).hexdigest() for p in Path(folder).rglob("*.parquet")}


def flat(buckets):
    return sorted((r["slot"], r["bucket_no"], *r["ptrs"]) for r in buckets.collect())


def test_append_equals_build_and_rewrites_nothing(spark, small, tmp_path):
    archive = Archive.of(spark, small)
    units = archive.units.persist()
    cut = units.agg(F.percentile_approx("unit_id", [0.3, 0.7])).first()[0]
    parts = [units.where(F.col("unit_id") <= cut[0]), units.where((F.col("unit_id") > cut[0]) & (F.col("unit_id") <= cut[1])), units.where(F.col("unit_id") > cut[1])]
    store = Store(spark, str(tmp_path / "index"), DESIGN, ranges=4)
    before, known = {}, []
    for part in parts:
        pairs = postings.single_pairs(part, DESIGN).select("slot", F.lit(0).cast("long").alias("code"), "unit_id")
        g = store.append(pairs, part.count())
        now = prints(tmp_path / "index")
        assert all(now[k] == v for k, v in before.items())  # nothing that was there has changed
        before = now
        known.append(flat(store.postings(g)))
        assert store.append(pairs, 0, g) == g and prints(tmp_path / "index") == now  # replayed
    whole = flat(postings.buckets(postings.single_pairs(units, DESIGN), ["slot"], DESIGN.bucket_capacity))
    assert known[2] == whole
    assert flat(store.postings(0)) == known[0]  # a reader pinned to the first generation
    assert all(len(x) - 2 == DESIGN.bucket_capacity for x in flat(store.sealed(2)))
    word = archive.hits.first()["word"]
    got = {r[0] for r in store.search(word).collect()}
    assert got >= {r[0] for r in units.where(F.array_contains("vocab", word)).select("unit_id").collect()}
    plan = store.search(word)._jdf.queryExecution().toString()
    assert "PushedFilters" in plan and "EqualTo(slot" in plan and "slot_range" in plan

    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(IndexSource)
    slot = known[2][0][0]
    seen = spark.read.format("slicetext").option("path", str(tmp_path / "index/sealed")).load()
    want = store.sealed(2).where(F.col("slot") == slot).count()
    assert seen.where(F.col("slot") == slot).count() == want
    pruned = spark.read.format("slicetext").option("path", str(tmp_path / "index/sealed")).option("slots", DESIGN.slots).option("ranges", 4).load().where(F.col("slot") == slot)
    assert pruned.count() == want and pruned.rdd.getNumPartitions() < seen.rdd.getNumPartitions()


def thirds(archive):
    units = archive.units.persist()
    cut = units.agg(F.percentile_approx("unit_id", [0.3, 0.7])).first()[0]
    return units, [units.where(F.col("unit_id") <= cut[0]), units.where((F.col("unit_id") > cut[0]) & (F.col("unit_id") <= cut[1])), units.where(F.col("unit_id") > cut[1])]


def test_slices_are_appended(spark, small, tmp_path):
    design = Design(width=97, m=5)
    archive = Archive.of(spark, small)
    units, parts = thirds(archive)
    queries = archive.hits.limit(40)
    store, before, answers = SliceStore(spark, str(tmp_path / "s"), design), {}, []
    for part in parts:
        g = store.append(part)
        now = prints(tmp_path / "s")
        assert all(now[k] == v for k, v in before.items())
        before = now
        assert store.append(part, g) == g and prints(tmp_path / "s") == now
        answers.append({tuple(r) for r in store.search(queries).collect()})
    whole = signatures.numbered(units)
    want = {tuple(r) for r in signatures.slice_search(signatures.slices(whole, design), whole, queries, design).collect()}
    assert answers[2] == want and {tuple(r) for r in store.search(queries, 0).collect()} == answers[0]
    assert store.n_units(2) == units.count() and store.sealed(2).count() == 0  # fewer units than a segment has


def test_a_full_segment_is_sealed(spark, tmp_path):
    store = SliceStore(spark, str(tmp_path / "s"), Design(width=13, m=2))
    sizes, at = (30_000, 5_000, 100), 0
    for size in sizes:
        store.append(spark.range(at, at + size).select(F.col("id").alias("unit_id"), F.array(F.concat(F.lit("w"), F.pmod("id", F.lit(3)).cast("string"))).alias("vocab")))
        at += size
    assert {r[0] for r in store.sealed(2).select("segment").distinct().collect()} == {1} and {r[0] for r in store.hot(2).select("segment").distinct().collect()} == {2}
    assert {r[0] for r in store._read("sealed", "segment long", 2).select("generation").distinct().collect()} == {1}
    asked = spark.createDataFrame([(0, "w1")], "query_id long, word string")
    assert {r["unit_id"] for r in store.search(asked).collect()} >= set(range(1, at, 3))
    assert store.search(asked, 0).agg(F.max("unit_id")).first()[0] < 30_000


def test_words_and_codes_are_appended(spark, small, tmp_path):
    design = Design(slots=64, code_bits=8, posting_bucket=20, record_bucket=76)
    archive = Archive.of(spark, small)
    units, parts = thirds(archive)
    queries = archive.hits.limit(60)
    words, codes, before = WordStore(spark, str(tmp_path / "w"), design), CodeStore(spark, str(tmp_path / "c"), design), {}
    for i, part in enumerate(parts):
        words.append(part)
        codes.append(postings.double_pairs(part, design), part.count())
        now = prints(tmp_path)
        assert all(now[k] == v for k, v in before.items())
        before = now
        seen = units.where(F.col("unit_id") <= part.agg(F.max("unit_id")).first()[0])
        assert {tuple(r) for r in words.search(queries).collect()} == {tuple(r) for r in baselines.scan(seen, queries).collect()}
        assert i or words.append(part, 0) == 0 and prints(tmp_path) == now
    recs = postings.word_records(units, design)
    assert sorted(tuple(r) for r in words.records().select("slot", "code", "record_no", "at_unit", "at_ordinal").collect()) == sorted(tuple(r) for r in recs.select("slot", "code", "record_no", "at_unit", "at_ordinal").collect())
    whole = postings.records(postings.double_pairs(units, design), design)
    got = {(r["slot"], r["code"]): r["record_no"] for r in codes.records().collect()}
    assert set(got) == {(r["slot"], r["code"]) for r in whole.collect()}
    by = {}
    for (slot, _), n in got.items():
        by.setdefault(slot, []).append(n)
    assert all(sorted(n) == list(range(len(n))) for n in by.values())
    word = queries.first()["word"]
    assert {r[0] for r in codes.search(word).collect()} >= {r[0] for r in units.where(F.array_contains("vocab", word)).select("unit_id").collect()}
    assert codes.records(0).count() < codes.records(2).count() and words.search(queries, 0).count() < words.search(queries).count()


def test_stream_equals_batch(spark, small, tmp_path):
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text")
    for i in range(3):
        docs.where(F.col("doc_id") % 3 == i).coalesce(1).write.parquet(str(tmp_path / f"in/{i}"))
    stops = text.stop_list(text.tokenize(docs))
    store = Store(spark, str(tmp_path / "index"), DESIGN)
    for _ in range(2):  # the second run finds nothing new
        stream = readers.arriving(spark, str(tmp_path / "in/*"))
        ingest.insert(stream, store, stops, str(tmp_path / "progress")).awaitTermination()
    assert store.latest() == 2 and store.manifest().count() == 3
    units, pairs = ingest.unit_pairs(docs, store, stops)
    got = store.postings().select("slot", F.explode("ptrs").alias("unit_id"))
    assert got.exceptAll(pairs.select("slot", "unit_id")).count() == 0 and got.count() == pairs.count()


def test_tail_state_places_pointers(spark, tmp_path):
    first = spark.createDataFrame([(s, u) for s in range(3) for u in range(20)], "slot long, unit_id long")
    second = spark.createDataFrame([(s, 100 + u) for s in range(2) for u in range(5)], "slot long, unit_id long")
    got = []
    stream = spark.readStream.schema("slot long, unit_id long").parquet(str(tmp_path / "in/*"))
    for part in (first, second):
        part.coalesce(1).write.parquet(str(tmp_path / f"in/{len(got)}"))
        query = ingest.tail_places(stream, 16).writeStream.foreachBatch(lambda df, _: got.extend(df.collect())).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
        query.awaitTermination()
    places = {(r["slot"], r["unit_id"]): r["bucket_no"] * 16 + r["place"] for r in got}
    assert places[0, 19] == 19 and places[1, 104] == 24 and len(places) == 70


def test_event_windows_stream_as_batch(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    stream = spark.readStream.schema(events.schema).option("pathGlobFilter", "events.parquet").parquet(small)
    seen = {}
    query = ingest.rates(stream).writeStream.outputMode("update").foreachBatch(lambda df, _: seen.update({(r["start"], r["event_type"]): r["n_events"] for r in df.collect()})).option("checkpointLocation", str(tmp_path / "r")).trigger(availableNow=True).start()
    query.awaitTermination()
    want = {(r["start"], r["event_type"]): r["n_events"] for r in ingest.rates(events).collect()}
    assert seen == want
    spans = ingest.sessions(events).agg(F.sum("n_events")).first()[0]
    assert spans == events.count()


def test_readers(spark, tmp_path):
    docs = spark.createDataFrame([(1, 'one, "two"'), (2, "drei\nvier")], "doc_id long, text string")
    docs.write.json(str(tmp_path / "j"))
    docs.write.csv(str(tmp_path / "c"), header=True, escape='"')
    docs.write.parquet(str(tmp_path / "p"))
    want = sorted(map(tuple, docs.collect()))
    assert [sorted(map(tuple, f(spark, str(tmp_path / x)).collect())) for f, x in ((readers.json, "j"), (readers.csv, "c"), (readers.parquet, "p"))] == [want] * 3
    (tmp_path / "t").mkdir()
    (tmp_path / "t/a.txt").write_text("some words")
    assert readers.text_files(spark, str(tmp_path / "t")).first()["text"] == "some words"
