import itertools
import zlib

import numpy as np

from slicetext.llm import line_crf


def test_marginals_by_enumeration():
    rng = np.random.default_rng(3)
    lengths = np.array([1, 4, 2, 5])
    starts = np.cumsum(lengths) - lengths
    logit, pair = rng.normal(0, 2, lengths.sum()), rng.normal(0, 1, (2, 2))
    got, expected = line_crf.marginals(logit, starts, lengths, pair, pairs=True)
    counts = np.zeros((2, 2))
    for s, n in zip(starts, lengths):
        weight, good, own = 0.0, np.zeros(n), np.zeros((2, 2))
        for y in itertools.product((0, 1), repeat=int(n)):
            w = np.exp(sum(logit[s + i] * v for i, v in enumerate(y)) + sum(pair[a, b] for a, b in zip(y, y[1:])))
            weight += w
            good += w * np.array(y)
            for a, b in zip(y, y[1:]):
                own[a, b] += w
        assert np.allclose(got[s : s + n], good / weight)
        counts += own / weight
    assert np.allclose(expected, counts)


def test_held_out_labels(spark, mid):
    rows = line_crf.op7_line_crf_quality(spark, mid).collect()
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{mid}/labels.parquet").collect()}
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) and 0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.7) for r in rows)
    judged = [(r["predicted"], labels[r["doc_id"]]) for r in rows if r["held_out"] and r["doc_id"] in labels]
    assert len(judged) > 50 and sum(a == b for a, b in judged) / len(judged) > 0.97


def test_scores_dont_see_labels_or_ids(spark, small, docs):
    labels = spark.read.parquet(f"{small}/labels.parquet")
    model = line_crf.fit(docs, labels)
    texts = [r["text"] for r in docs.orderBy("doc_id").collect()]
    got = [r["score"] for r in line_crf.score(docs, model).orderBy("doc_id").collect()]
    assert np.allclose(got, model.scores(texts)) and np.allclose(model.scores(texts[5:9]), model.scores(texts)[5:9])


def test_odd_documents(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (1, 1), (5, 0), (7, 1), (None, 1), (8, None)], "doc_id long, quality int")
    model = line_crf.fit(odd, labels)
    got = line_crf.score(odd, model)
    assert got.columns == [*[c for c in odd.columns if c != "score"], "score"] and got.count() == odd.count()
    rows = {r["doc_id"]: r["score"] for r in got.collect()}
    assert rows[2] == rows[3] and all(0 <= s <= 1 for s in rows.values())
    untaught = line_crf.fit(odd, labels.limit(0))
    assert {r["score"] for r in line_crf.score(odd, untaught).collect()} == {0.5}
    assert line_crf.score(none, model).count() == 0


def test_sample_is_bounded_and_counts_an_id_once(spark):
    docs = spark.createDataFrame([(1, "A fine line of words.")] * 300 + [(1, "other text")] + [(2, "###|||###")] * 3 + [(3, "x\n" * 5000), (4, "Another fine line.")], "doc_id long, text string").repartition(4)
    labels = spark.createDataFrame([(1, 1), (2, 0), (3, 0), (4, 1), (9, 1)], "doc_id long, quality int")
    seen = []
    real, line_crf.train = line_crf.train, lambda features, y, *a: seen.append(([len(f) for f in features], y)) or real(features, y, *a)
    try:
        line_crf.fit(docs, labels, max_lines=100)
    finally:
        line_crf.train = real
    assert seen == [([1, 1, 1], [1, 0, 1])]
