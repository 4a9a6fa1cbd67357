"""Counting by spans of units: the same chains, records and insertions as unit by unit, from far fewer rows."""

import hashlib
import random
from collections import Counter, defaultdict

import pytest

from slicetext.functions import held, text
from slicetext.operators import measures
from slicetext.plans import experiments
from slicetext.plans.archive import Archive
from slicetext.plans.design import DOUBLE, EXACT, SINGLE, Design

DESIGNS = [(0, SINGLE, Design(slots=7, code_bits=0, posting_bucket=20)), (1, DOUBLE, Design(slots=3, code_bits=2, posting_bucket=12, record_bucket=14)), (2, EXACT, Design(slots=3, code_bits=2, posting_bucket=12, record_bucket=40)), (3, SINGLE, Design(slots=5000, code_bits=0))]


@pytest.fixture(autouse=True, scope="module")
def several_spans(spark):
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    yield
    spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(4)
    return {rng.randrange(10**12): [f"w{int(rng.paretovariate(0.7)) % 300}" for _ in range(rng.choice([0, 1, 12]))] for _ in range(400)}


@pytest.fixture(scope="module")
def units(spark, texts):
    rows = [(u, words, list(dict.fromkeys(words))) for u, words in texts.items()]
    return held.hold(spark.createDataFrame(rows, "unit_id long, words array<string>, vocab array<string>").repartition(5))


def places(word, design):
    digest = hashlib.md5(word.encode()).hexdigest()
    return int(digest[:8], 16) % design.slots, int(digest[8:16], 16) % (1 << design.code_bits)


def test_insertions_unit_by_unit(spark, texts, units):
    """Accesses counted as each unit arrives, with words of a unit that share chains."""
    grid = measures.grid_of(spark, DESIGNS)
    got = {r["design_id"]: r for r in measures.insertions(measures.structures(units, grid), grid, len(texts)).collect()}
    for i, method, d in DESIGNS:
        chains, records, shared, was, ends = Counter(), defaultdict(list), 0, 0, []
        arrived = []
        for u in sorted(texts):
            words = list(dict.fromkeys(texts[u]))
            keys = [(*places(w, d), w if method == EXACT else "") for w in words]
            for key in keys if method == EXACT else sorted(set(keys)):
                if key not in records[key[0]]:
                    records[key[0]].append(key)
            was += sum(-(-chains[key] // d.bucket_capacity) for key in keys)
            shared += len(keys) - len(set(keys))
            chains.update(set(keys))
            arrived += keys
        room = d.records_capacity(method == EXACT) if method != SINGLE else 1
        fixed = {key: {SINGLE: 2, DOUBLE: 3, EXACT: 4}[method] + (records[key[0]].index(key) // room if method != SINGLE else 0) for key in chains}
        was += sum(fixed[key] for key in arrived)
        ends = sum(fixed[key] - (-chains[key] // d.bucket_capacity) for key in arrived)
        assert got[i]["as_was"] == pytest.approx(was / len(texts), rel=1e-12) and got[i]["final"] == pytest.approx(ends / len(texts), rel=1e-12)
        assert method == EXACT or shared > 0 or d.slots == 5000


def test_spans_are_fewer_than_pairs(spark, texts, units):
    """What is shuffled after hashing is a row a chain and span, whatever number of units is behind it."""
    grid = measures.grid_of(spark, DESIGNS[:2])
    found = measures.spans(units, grid).collect()
    pairs = sum(len(set(w)) for w in texts.values())
    assert sum(r["words"] for r in found) == 2 * pairs and len(found) < pairs
    assert len({r["span"] for r in found}) > 1 and all(len(r["ranks"]) == len(r["more"]) and r["n"] + sum(r["more"]) == r["words"] for r in found)


def test_levels_share_one_count(spark, small):
    """Every level of a footprint reads the same kept counts (made again for each level before)."""
    archive, grid = Archive.of(spark, small), measures.grid_of(spark, experiments.PUBLISHED)
    built = measures.structures(archive.units, grid)
    assert all(built[name].is_cached for name in ("spans", "heads", "double", "exact", "words"))


def test_slot_load_keeps_no_units(spark, small):
    held.hold(spark.range(1))
    experiments.QUERIES["slot_load"](spark, small).collect()
    assert [f.columns for f in held._held] == [["word", "tf"]]  # the units of the whole table were kept for a count of words
    archive = Archive.of(spark, small)
    assert {r["word"] for r in text.vocabulary(archive.tokens, archive.stops).collect()} == {r["word"] for r in archive.words.collect()}
