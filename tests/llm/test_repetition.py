import random
from collections import Counter

from slicetext.llm import repetition


def brute(words, least, window=5):
    n, covered, longest, windows = len(words), set(), 0, set()
    seen = Counter(tuple(words[i : i + window]) for i in range(n - window + 1))
    for i in range(n - window + 1):
        if seen[tuple(words[i : i + window])] > 1:
            windows.update(range(i, i + window))
    for i in range(n):
        reach = 0
        for j in range(n):
            k = 0
            while i != j and max(i, j) + k < n and words[i + k] == words[j + k]:
                k += 1
            reach = max(reach, k)
        if reach >= least:
            covered.update(range(i, i + reach))
        longest = max(longest, reach if reach >= min(least, window) else 0)
    return len(windows), len(covered), longest


def test_against_brute_force():
    random.seed(3)
    for _ in range(120):
        texts = [" ".join(random.choice("ab" if random.random() < 0.5 else "abcdef") for _ in range(random.randint(0, 40))) for _ in range(random.randint(1, 5))]
        for text, got in zip(texts, repetition.measure(texts, 3)):
            assert got[4:] == brute(text.split(), 3)
            spans = {p for length, places in repetition.maximal_repeats(text.split(), 3) for at in places for p in range(at, at + length)}
            assert len(spans) == got[5]


def test_maximal_repeats_are_maximal():
    words = "x a b c y a b c z a b".split()
    assert repetition.maximal_repeats(words, 2) == [(3, [1, 5]), (2, [1, 5, 9])]


def test_base_figures():
    text = "a b#\na b#\n\n a\x0bb é\na b#"
    n, chars, symbols, dup, *_ = repetition.measure([text])[0]
    assert (n, chars, symbols, dup) == (9, 12, 3, 2)


def test_verdicts(spark):
    clean = " ".join(f"w{i}" for i in range(300))
    passage = " ".join(f"p{i}" for i in range(60))
    rows = [(1, clean), (2, f"{clean} {passage} {clean.upper()} q {passage} " + " ".join(f"z{i}" for i in range(200))), (3, "spam " * 50), (4, "a few words")]
    got = {r["doc_id"]: (r["base_failed"], r["kept"]) for r in repetition.judged(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (False, True), 2: (False, False), 3: (True, False), 4: (True, False)}


def test_whole_table_and_odd_documents(spark, small, docs, odd, none):
    rows = repetition.op3_suffix_repetition(spark, small).collect()
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert len(rows) == len(texts)
    for r in rows[:60]:
        words = texts[r["doc_id"]].encode().split()
        assert r["n_words"] == len(words)
        seen = Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
        assert r["n_repeat_words"] == len({p for i in range(len(words) - 4) if seen[tuple(words[i : i + 5])] > 1 for p in range(i, i + 5)})
    got = repetition.judged(odd).collect()
    assert len(got) == odd.count() and all(r["n_words"] == 0 and not r["kept"] for r in got if r["doc_id"] in (2, 3, 4))
    assert [r["n_repeat_words"] for r in got if r["doc_id"] == 5] == [30_000]
    assert repetition.judged(none).count() == 0
