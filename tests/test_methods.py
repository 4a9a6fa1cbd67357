"""Index methods against scanning, against each other, and against walks in plain Python."""

import random
from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from slicetext.api import BitmapUnits, Index, TextArchive, method_of
from slicetext.functions import bitmaps, hashing, text
from slicetext.operators import baselines, measures, postings, signatures, workload
from slicetext.plans.archive import Archive
from slicetext.plans.design import CODED, DOUBLE, EXACT, ROWS, SINGLE, SLICES, Design

DESIGNS = {ROWS: Design(width=499, m=5), CODED: Design(slots=2048, code_bits=0), SLICES: Design(width=499, m=5), SINGLE: Design(slots=2048, code_bits=0), DOUBLE: Design(slots=256, code_bits=3), EXACT: Design(slots=256, code_bits=3, record_bucket=40)}


@pytest.fixture(scope="module")
def archive(spark, small):
    made = Archive.of(spark, small)
    made.units = made.units.persist()
    return made


@pytest.fixture(scope="module")
def asked(archive):
    return workload.hits(archive.words, 60).persist()


def rows(frame):
    return sorted(map(tuple, frame.collect()))


@pytest.fixture(scope="module")
def truth(archive, asked):
    return rows(baselines.scan(archive.units, asked).select("query_id", "unit_id"))


@pytest.mark.parametrize("method", sorted(DESIGNS))
def test_no_dismissals_and_true_answers(archive, asked, truth, method):
    index = Index(method, DESIGNS[method], archive.units)
    near = set(rows(index.search_many(asked)))
    assert near >= set(truth)
    assert rows(index.search_many(asked, verify=True)) == truth
    if method == EXACT:
        assert near == set(truth)


def test_rows_and_slices_are_one_matrix(archive, asked):
    d = DESIGNS[ROWS]
    one = rows(Index(ROWS, d, archive.units).search_many(asked))
    assert one == rows(Index(SLICES, d, archive.units).search_many(asked))
    few, d = archive.units.where("block_no = 0").limit(40), Design(width=101, m=3)
    built = signatures.row_signatures(few, d).select("unit_id", "sig")
    local = signatures.row_signatures_local(few, d).select("unit_id", F.col("sig").alias("other"))
    assert built.join(local, "unit_id").where("sig = other").count() == few.count()


def test_coded_rows_and_single_slices_agree(archive, asked):
    d = DESIGNS[SINGLE]
    assert rows(Index(CODED, d, archive.units).search_many(asked)) == rows(Index(SINGLE, d, archive.units).search_many(asked))


def test_double_is_single_with_joint_hash(archive):
    d = DESIGNS[DOUBLE]
    two = postings.double_pairs(archive.units, d).select(hashing.joint(F.col("slot"), F.col("code"), d.code_bits).alias("slot"), "unit_id")
    one = postings.single_pairs(archive.units, d, lambda w: hashing.joint(hashing.slot(w, d.slots), hashing.code(w, d.code_bits), d.code_bits))
    assert one.exceptAll(two).count() == 0 and two.exceptAll(one).count() == 0
    assert d.joint().slots == 2048


def test_two_level_numbering_equals_one(archive):
    pairs = postings.single_pairs(archive.units, Design(slots=64, code_bits=0))
    whole = rows(postings.pack(pairs, ["slot"], 16))
    assert whole == rows(postings.pack(pairs, ["slot"], 16, span=1 << 24))


def test_measured_reads_equal_a_walk(spark, archive, asked):
    """Buckets walked one by one in plain Python, by the counting rules."""
    designs = [(0, SINGLE, DESIGNS[SINGLE]), (1, DOUBLE, DESIGNS[DOUBLE]), (2, EXACT, DESIGNS[EXACT])]
    grid = measures.grid_of(spark, designs)
    built = measures.structures(archive.units, grid)
    absent = spark.createDataFrame([(1000 + i, f"zq{i}xx", "miss") for i in range(40)], "query_id long, word string, kind string")
    queries = asked.unionByName(absent)
    got = {(r["design_id"], r["query_id"]): (r["reads"], r["candidates"]) for r in measures.search_reads(built, queries, grid).collect()}
    units = sorted((r["unit_id"], r["vocab"], r["words"]) for r in archive.units.select("unit_id", "vocab", "words").collect())
    words = sorted({w for _, v, _ in units for w in v} | {r["word"] for r in queries.collect()})
    hashed = spark.createDataFrame([(w,) for w in words], "word string")
    for i, method, d in designs:
        place = {r["word"]: (r["s"], r["c"]) for r in hashed.select("word", hashing.slot(F.col("word"), d.slots).alias("s"), hashing.code(F.col("word"), d.code_bits).alias("c")).collect()}
        chains, order = defaultdict(list), defaultdict(list)
        for unit, vocab, said in units:
            first = sorted(vocab, key=said.index) if method == EXACT else sorted(vocab, key=lambda w: place[w][1])
            for w in first:
                s, c = place[w]
                key = s if method == SINGLE else (s, c) if method == DOUBLE else w
                if key not in chains and method != SINGLE:
                    order[s].append((c, key))
                if unit not in chains[key]:
                    chains[key].append(unit)
        per = 1 if method == SINGLE else d.records_capacity(method == EXACT)
        for q in queries.collect():
            s, c = place[q["word"]]
            if method == SINGLE:
                reads, found = 1 + -(-len(chains.get(s, [])) // d.bucket_capacity), len(chains.get(s, []))
            else:
                reads, chain, hit = 1, [], False
                for n, (code, key) in enumerate(order[s]):
                    reads += n % per == 0  # a bucket is read
                    if code == c:
                        reads += method == EXACT  # a word is looked at
                        if method == DOUBLE or key == q["word"]:
                            chain, hit = chains[key], True
                            if q["kind"] == "hit":
                                break
                assert hit or q["kind"] == "miss"
                reads, found = reads + -(-len(chain) // d.bucket_capacity), len(chain)
            assert got[i, q["query_id"]] == (reads, found), (method, q)


def test_row_code_round_trip():
    random.seed(5)
    for _ in range(200):
        slots = random.choice([1, 7, 64, 1000, 8192])
        chosen = sorted(random.sample(range(slots), random.randint(0, min(slots, 60))))
        assert signatures.decode_row(signatures.encode_row(chosen, slots), slots) == chosen


def test_coded_size_formula(spark, archive):
    d = DESIGNS[CODED]
    coded = signatures.with_code(signatures.coded_rows(archive.units, d).limit(50), d.slots)
    for r in coded.select("coded", signatures.coded_bits(F.col("sparse"), d.slots).alias("n")).collect():
        assert len(r["coded"]) == 1 + -(-r["n"] // 8)


def test_bitmaps_decode(spark):
    seqs = [1, 9, 32_768, 32_769, 70_000]
    made = spark.createDataFrame([(s,) for s in seqs], "seq long").groupBy(bitmaps.segment(F.col("seq")).alias("segment")).agg(bitmaps.collect(F.col("seq")).alias("bits"))
    assert sorted(r["seq"] for r in bitmaps.decode(made).collect()) == seqs
    spark.udtf.register("bitmap_units", BitmapUnits)
    made.createOrReplaceTempView("made_bitmaps")
    assert sorted(r[0] for r in spark.sql("SELECT u.seq FROM made_bitmaps m, LATERAL bitmap_units(m.bits, CAST(m.segment AS INT)) u").collect()) == seqs


def test_framework_cells():
    assert method_of("row", False, 3) == ROWS and method_of("column", False, 1) == SLICES
    assert method_of("row", True, 1) == CODED and method_of("column", True, 1, exact=True) == EXACT
    with pytest.raises(ValueError):
        method_of("column", True, 2)


def test_new_row_scheme_gives_slices_too(spark, archive, asked, truth):
    """Another word-to-positions function works by row and by slice alike."""
    scheme = lambda w: F.array(hashing.slot(w, 499).cast("int"), hashing.code(w, 8).cast("int"))
    d = Design(width=499, m=2)
    one = rows(Index(ROWS, d, archive.units, scheme).search_many(asked))
    assert one == rows(Index(SLICES, d, archive.units, scheme).search_many(asked)) and set(one) >= set(truth)


def test_edge_units(spark):
    docs = spark.createDataFrame([(1, ""), (2, None), (3, "the the the"), (4, "Élan élan ÉLAN 42"), (5, "the rare")], "doc_id long, text string")
    tokens = text.tokenize(docs)
    assert text.stop_list(tokens, 1) == ["the"]
    units = {r["unit_id"]: r for r in text.unit_vocab(text.whole(tokens), ["the"]).collect()}
    assert units[1]["vocab"] == [] and units[2]["vocab"] == [] and units[3]["vocab"] == [] and units[3]["n_distinct"] == 1
    assert units[4]["vocab"] == ["élan", "42"]
    assert text.blocks_by_words(tokens, 2).groupBy("doc_id").count().where("doc_id = 3").first()["count"] == 2
    index = TextArchive(spark, width=None, stops=1).add(docs).index(SINGLE, Design(slots=8, code_bits=0))
    assert [r[0] for r in index.search("ÉLAN", verify=True).collect()] == [4]
    assert index.search("the", verify=True).count() == 0
    index.register("few_words")
    assert {4} <= {r[0] for r in spark.sql("SELECT * FROM few_words('élan')").collect()}


def test_equal_vocab_blocks(spark, archive):
    blocks = text.unit_vocab(text.blocks_by_distinct(archive.tokens, archive.stops, 58), archive.stops)
    sizes = blocks.groupBy("doc_id").agg(F.max("block_no").alias("last"), F.collect_list(F.struct("block_no", F.size("vocab").alias("n"))).alias("x"))
    for r in sizes.collect():
        assert all(x["n"] == 58 for x in r["x"] if x["block_no"] < r["last"]) and all(x["n"] <= 58 for x in r["x"])
    said = blocks.groupBy("doc_id").agg(F.sum(F.size("words")).alias("n")).join(archive.tokens.select("doc_id", F.size("words").alias("m")), "doc_id")
    assert said.where("n <> m").count() == 0


def test_bucket_boundaries(spark):
    units = spark.createDataFrame([(i, ["w"] if i < 17 else ["v"]) for i in range(33)], "unit_id long, vocab array<string>")
    d = Design(slots=1 << 20, code_bits=0)
    lengths = sorted(r["n_buckets"] for r in postings.directory(postings.single_pairs(units, d), ["slot"], d.bucket_capacity).collect())
    assert d.bucket_capacity == 16 and lengths == [1, 2]
    assert Design(record_bucket=36).records_capacity() == 6 and Design(record_bucket=76).records_capacity(True) == 8
    with pytest.raises(ValueError):
        Design(posting_bucket=4)


def test_ordered_slots_keep_order(spark, archive):
    cuts = hashing.cut_points(archive.words, 32)
    assert cuts == sorted(cuts) and len(cuts) > 20
    got = archive.words.select("word", hashing.ordered_slot(F.col("word"), cuts).alias("s")).orderBy("word").collect()
    assert all(a["s"] <= b["s"] for a, b in zip(got, got[1:]))


def test_plans_have_no_python_and_prune(spark, archive, tmp_path):
    d = DESIGNS[SINGLE]
    made = postings.buckets(postings.single_pairs(archive.units, d), ["slot"], d.bucket_capacity)
    made.withColumn("slot_range", F.floor(F.col("slot") / 128)).write.partitionBy("slot_range").parquet(str(tmp_path / "p"))
    slot = hashing.slot(F.lit("base"), d.slots)
    plan = spark.read.parquet(str(tmp_path / "p")).where((F.col("slot") == slot) & (F.col("slot_range") == F.floor(slot / 128)))._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(slot_range" in plan and "EqualTo(slot" in plan
    for frame in (made, Index(DOUBLE, DESIGNS[DOUBLE], archive.units).tables["intermediate"], Index(SLICES, DESIGNS[SLICES], archive.units).tables["slices"]):
        plan = frame._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan
