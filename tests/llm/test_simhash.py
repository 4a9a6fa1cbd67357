import random

import xxhash
from pyspark.sql import functions as F

from slicetext.llm import simhash
from slicetext.llm.common import components


def plain(text, width=3):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").encode().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def roots(pairs, nodes):
    up = {n: n for n in nodes}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {n: find(n) for n in nodes}


def test_fingerprint_by_definition(docs):
    random.seed(2)
    texts = [None, "", "One", "a B", "É é x y z", "x " * 700] + [r["text"] for r in docs.limit(40).collect()] + [" ".join(random.choice("abc") for _ in range(random.randint(1, 600))) for _ in range(30)]
    for t in texts:
        assert simhash.fingerprint(t) == plain(t)


def signed(x):
    return x - (1 << 64) if x >> 63 else x


def test_links_are_complete(spark):
    """Clusters around some centres, dense ones included, against all pairs."""
    random.seed(7)
    prints = set()
    for _ in range(30):
        centre = random.getrandbits(64)
        for _ in range(random.choice([1, 3, 10, 120])):
            x = centre
            for _ in range(random.randint(0, 4)):
                x ^= 1 << random.randrange(64)
            prints.add(signed(x))
    prints = sorted(prints)
    want = roots([(a, b) for i, a in enumerate(prints) for b in prints[:i] if bin((a ^ b) & (1 << 64) - 1).count("1") <= 2], prints)
    frame = spark.createDataFrame([(p,) for p in prints], "fp long")
    for dense in (4, 64, 10**6):
        got = {r["node"]: r["root"] for r in components(simhash.links(frame, dense=dense)).collect()}
        assert {p: got.get(p, p) for p in prints} == want
    two = frame.crossJoin(spark.createDataFrame([(0,), (1,)], "seed int")).where("seed = 0 or fp % 2 = 0")
    apart = simhash.links(two, dense=8, by=("seed",)).collect()
    assert {tuple(sorted((r["u"], r["v"]))) for r in apart if r["seed"]} <= {tuple(sorted((r["u"], r["v"]))) for r in apart if not r["seed"]} | {(a, b) for a in prints for b in prints if not a % 2 and not b % 2}
    assert {r["node"]: r["root"] for r in components(spark.createDataFrame([(r["u"], r["v"]) for r in apart if not r["seed"]], "u long, v long")).collect()} == {p: r for p, r in want.items() if list(want.values()).count(r) > 1}
    three = simhash.links(frame, max_bits=3, m=7, dense=16)
    want = roots([(a, b) for i, a in enumerate(prints) for b in prints[:i] if bin((a ^ b) & (1 << 64) - 1).count("1") <= 3], prints)
    got = {r["node"]: r["root"] for r in components(three).collect()}
    assert {p: got.get(p, p) for p in prints} == want


def test_crowded_keys_of_unrelated_texts(spark):
    """Fingerprints that share their leading segments but little else meet in longer chains only, with every link found."""
    random.seed(11)
    same = random.getrandbits(26)
    prints = [same | random.getrandbits(38) << 26 for _ in range(400)]
    prints += [p ^ 1 << 30 ^ 1 << random.randrange(40, 64) for p in prints[:50]]
    prints = sorted({signed(p) for p in prints})
    want = {(a, b) for b in prints for a in prints if a < b and bin((a ^ b) & (1 << 64) - 1).count("1") <= 2}
    frame = spark.createDataFrame([(p,) for p in prints], "fp long")
    got = {(r["u"], r["v"]) for r in simhash.links(frame, dense=8).collect()}
    assert got == want and len(want) >= 50


def test_components_of_long_chains(spark):
    edges = [(i, i + 1) for i in range(300)] + [(1000, 1000 + i) for i in range(1, 50)] + [(7, 7)]
    random.shuffle(edges)
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert all(got[i] == 0 for i in range(301)) and all(got[1000 + i] == 1000 for i in range(50))
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_whole_table(spark, small, docs):
    rows = simhash.op6_simhash_components(spark, small).collect()
    ids = {r["doc_id"]: plain(r["text"]) for r in docs.collect()}
    assert {r["doc_id"]: r["fingerprint"] for r in rows} == {d: f"{p:016x}" for d, p in ids.items()}
    names = sorted(ids)
    want = roots([(a, b) for i, a in enumerate(names) for b in names[:i] if bin(ids[a] ^ ids[b]).count("1") <= 2], names)
    assert {r["doc_id"]: r["component_id"] for r in rows} == want


def test_odd_documents(spark, odd, none):
    got = simhash.near_duplicates(odd).collect()
    assert len(got) == odd.count()
    assert {r["component_id"] for r in got if r["doc_id"] in (2, 3, 4)} == {2} and {r["component_id"] for r in got if r["doc_id"] in (7, 8)} == {7}
    assert simhash.near_duplicates(none).count() == 0
