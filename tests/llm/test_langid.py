import math
import zlib

import numpy as np

from slicetext.llm import langid


def every_way(word, chance, pieces, strange):
    """Sum over all segmentations, one by one."""
    if not word:
        return 1.0
    total = sum(chance[word[:k]] * every_way(word[k:], chance, pieces, strange) for k in range(1, len(word) + 1) if word[:k] in pieces)
    return total + (strange * every_way(word[1:], chance, pieces, strange) if word[0] not in pieces else 0.0)


def test_likelihood_by_enumeration():
    path = langid.vocabulary_path()
    model = langid.train([("en", "the thing that they think"), ("de", "das ding das sie denken ß")], path)
    auto, n = langid.automaton(path)
    for word in ("the", "ding", "ßthat", "☃x", "denken"):
        for j in range(2):
            chance = {name: model.table[v // langid.LONGEST, j] for name, v in auto.items()}
            want = math.log(every_way(langid.MARK + word, chance, set(chance), langid.STRANGE))
            assert math.isclose(model.likelihoods([word])[0, j], want, rel_tol=1e-9)
    long = "the" * 400
    assert np.isfinite(model.likelihoods([long])).all()
    assert np.allclose(model.table[:n].sum(axis=0), 1)


def test_held_out_languages(spark, mid):
    rows = langid.op8_segmentation_language(spark, mid).collect()
    langs = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{mid}/documents.parquet").select("doc_id", "lang").collect()}
    assert len(rows) == len(langs) and all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
    right = [r["lang_pred"] == langs[r["doc_id"]] for r in rows if r["held_out"]]
    assert sum(right) / len(right) > 0.98


def test_odd_documents(spark, odd, none):
    model = langid.fit(odd)
    assert set(model.langs) == {"de", "en", "xx"}
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.predict(odd, model).collect()}
    assert got[2] == got[3] == got[4] == ("und", 0.0) and got[5][0] == "de" and got[7] == got[8]
    assert langid.predict(odd, model).columns == [*[c for c in odd.columns if c != "score"], "lang_pred", "score"]
    untaught = langid.fit(none)
    assert {r["lang_pred"] for r in langid.predict(odd, untaught).collect()} == {"und"}
    assert langid.predict(none, model).count() == 0


def test_sample_is_bounded_and_by_hash(spark, docs):
    few = langid.fit(docs, max_docs=3)
    assert np.isclose(np.exp(few.prior).max(), 0.25)  # three documents of each of four languages


def test_prior_counts_all_rows(spark, docs):
    few = langid.fit(docs, max_docs=3)
    rows = {r["lang"]: r["count"] for r in docs.where("lang is not null and text is not null and doc_id is not null").groupBy("lang").count().collect()}
    want = np.array([rows[g] for g in few.langs]) / sum(rows.values())
    assert want.max() > 0.5
    neutral = langid.Model(few.langs, few.prior, np.ones_like(few.table), few.path, few.shares)
    langs, scores = neutral.predict(["a"])
    assert langs == [few.langs[want.argmax()]] and math.isclose(scores[0], want.max())


def test_long_words_are_summed_whole():
    path = langid.vocabulary_path()
    word = ("thinkingdenken" * 30)[: 2 * langid.SPAN + 7]
    model = langid.train([("en", "the thing that they think " + word), ("de", "das ding das sie denken ß")], path)
    auto, n = langid.automaton(path)
    for w in (word, word + "☃ß" * 9):
        for j in range(2):
            chance = {name: model.table[v // langid.LONGEST, j] for name, v in auto.items()}
            said, logs = langid.MARK + w, [0.0]
            for end in range(1, len(said) + 1):
                terms = [logs[start] + math.log(chance[said[start:end]]) for start in range(max(0, end - 40), end) if said[start:end] in chance]
                if said[end - 1] not in chance:
                    terms.append(logs[end - 1] + math.log(langid.STRANGE))
                logs.append(np.logaddexp.reduce(terms))
            assert math.isclose(model.likelihoods([w, "the"])[0, j], logs[-1], rel_tol=1e-9)
    assert np.allclose(model.table[:n].sum(axis=0), 1)


def test_long_words_teach_whole(monkeypatch):
    path, word = langid.vocabulary_path(), "thinkingdenken" * 5
    rows = [("en", f"the thing {word} {word}"), ("de", "das ding")]
    whole = langid.train(rows, path).table
    monkeypatch.setattr(langid, "SPAN", 20)
    assert np.allclose(langid.train(rows, path).table, whole)


def test_numbers_are_no_letters():
    import regex

    assert langid.words_of("½ ² Ⅷ ⑤ 12_3 ٣") == [] and langid.words_of("一二 naïve ǅa ªº x2y a²b") == ["一二", "naïve", "ǆa", "ªº", "x", "y", "a", "b"]
    every = "".join(chr(c) + " " for c in range(0x32000) if not 0xD800 <= c < 0xE000)
    known = [c for c in every.split() if regex.fullmatch(r"\p{L}", c) and c.isalpha() and len(c.lower()) == 1]
    assert langid.words_of(" ".join(known)) == [c.lower() for c in known]


def test_sample_is_bounded_and_counts_an_id_once(spark):
    rows = [(1, "und der die das ist nicht", "de")] * 500 + [(1, "the and of to in is", "de")] + [(2, "the and of to in is that", "en"), (3, "x" * 5000, "en"), (4, "for with the was his they", "en")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(5)
    model = langid.fit(frame, max_chars=200)
    assert model.langs == ["de", "en"] and model.predict(["the they was", None])[0] == ["en", "und"]
    assert abs(float(np.exp(model.shares[0])) - 501 / 504) < 1e-9
