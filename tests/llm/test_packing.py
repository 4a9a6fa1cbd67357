import random
import zlib

import numpy as np

from slicetext.llm import packing


def check_places(rows, capacity=packing.CAPACITY):
    """Sequences are gapless from 0, don't overlap and hold at most the capacity."""
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    return len(by)


def test_ids_equal_the_tokenizer():
    own = packing.words(packing.vocabulary_path())
    random.seed(1)
    alphabet = "aZé'sÜ ß\n\t\x85\xa0\x1c,.!??9²½ªµ'tre'veſİıĿǅ¨_-©×÷Ā\x00\x7f\xad日☃"
    texts = ["", "it's", "<|endoftext|>", "don''t 12,5"] + ["".join(random.choice(alphabet) for _ in range(random.randint(0, 14))) for _ in range(2000)]
    for t in texts:
        assert np.frombuffer(own.packed(t), np.uint32).tolist() == own.tokenizer.encode(t, add_special_tokens=False).ids, t


def test_ids_of_capitals_that_leave_the_range():
    own = packing.words(packing.vocabulary_path())
    far = [chr(c) for c in range(0x250) if max(chr(c).lower()) > "\u024f"]
    assert len(far) > 10
    for t in ["\u018fliyev", "a name like \u018fliyev's", "<|ENDOFTEXT|>", "a<|StartOfText|>b", *far, *(f"x{c}y 1{c}" for c in far)]:
        assert np.frombuffer(own.packed(t), np.uint32).tolist() == own.tokenizer.encode(t, add_special_tokens=False).ids, t


def test_whole_table(spark, small):
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()}
    rows = packing.op2_genetic_packing(spark, small).collect()
    own = packing.words(packing.vocabulary_path())
    parts = {}
    for r in rows:
        parts.setdefault(r["doc_id"], []).append(r)
    assert set(parts) == set(docs)
    for doc, text in docs.items():
        ids = np.array([*own.tokenizer.encode(text, add_special_tokens=False).ids, 0], np.uint32)
        at = 0
        for i, r in enumerate(sorted(parts[doc], key=lambda r: r["piece"])):
            assert (r["piece"], r["start"]) == (i, at) and r["ids_crc32"] == zlib.crc32(ids[at : at + r["length"]].tobytes())
            assert r["length"] == min(2048, len(ids) - at)
            at += r["length"]
        assert at == len(ids)
    counts = np.zeros(2049, np.int64)
    for r in rows:
        counts[r["length"]] += 1
    assert check_places(rows) == packing.lower_bound(counts)


def test_genetic_steps_keep_all_pieces():
    rng = random.Random(4)
    for _ in range(30):
        capacity = rng.choice([10, 37, 100])
        counts = np.zeros(capacity + 1, np.int64)
        for _ in range(rng.randint(0, 120)):
            counts[rng.randint(1, capacity)] += 1
        one, other = (packing.best_fit(counts.copy(), rng, x) for x in (0.0, 0.5))
        for runs in (one, other, packing.cross(one, other, counts, rng), packing.mutate(one, counts, rng), packing.evolve(counts, [one], 1, packing.lower_bound(counts), 3, 4).runs):
            held = np.zeros_like(counts)
            for content, n in runs:
                assert sum(content) <= capacity
                for length in content:
                    held[length] += n
            assert (held == counts).all()
            assert -packing.merit(runs, capacity)[0] >= packing.lower_bound(counts)


def test_evolution_improves_a_hard_case():
    counts = np.zeros(101, np.int64)  # triples of 26 + 35 + 39 that largest-first takes apart
    for length in (26, 35, 39):
        counts[length] = 40
    for length in (51, 27, 22):
        counts[length] = 30
    goal = packing.lower_bound(counts)
    assert packing.evolve(counts, [], 2, goal, 10, 12).bins() <= -packing.merit(packing.best_fit(counts.copy(), random.Random(0)), 100)[0]


def test_islands_migrate(spark):
    counts = np.zeros(101, np.int64)
    counts[[34, 35, 31, 52, 48, 29]] = 25
    found = packing.pack(spark, counts, islands=3, epochs=2)
    assert sum(n * len(c) for c, n in found.runs) == 150
    assert found.epochs == 2 and found.crossings >= 3 * 2 * packing.POPULATION // 2
    assert found.bins() <= found.greedy
    assert packing.pack(spark, np.zeros(101, np.int64)).runs == []


def test_every_island_crosses_on_the_given_table(spark, mid):
    """Crossovers and a migration happen though plain best fit may already meet the bound, and make nothing worse."""
    pieces = packing.tokenized(spark.read.parquet(f"{mid}/documents.parquet"))
    counts = np.zeros(2049, np.int64)
    for r in pieces.groupBy("length").count().collect():
        counts[r["length"]] = r["count"]
    found = packing.pack(spark, counts)
    assert found.epochs >= 2 and found.crossings >= 2 * packing.ISLANDS * packing.POPULATION // 2
    assert packing.lower_bound(counts) <= found.bins() <= found.greedy


def test_ranges_follow_the_count(spark, mid, monkeypatch):
    docs = spark.read.parquet(f"{mid}/documents.parquet").select("doc_id", "text")
    monkeypatch.setattr(packing, "ROWS", 3)
    rows = packing.packed(docs).collect()
    check_places(rows)
    monkeypatch.setattr(packing, "RANGES", 2)
    assert check_places(packing.packed(docs).collect()) == check_places(rows)


def test_odd_documents(spark, odd, none):
    rows = packing.packed(odd).collect()
    assert sum(r["piece"] == 0 for r in rows) == odd.count()
    assert [r["length"] for r in rows if r["doc_id"] in (2, 3, 4)] == [1, 1, 1]
    assert sum(r["length"] for r in rows if r["doc_id"] == 5) == 30_001
    check_places(rows)
    assert packing.packed(none).count() == 0
