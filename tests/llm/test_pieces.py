import random
import zlib

import pytest

from slicetext.llm import pieces


@pytest.fixture(scope="module")
def own():
    return pieces.pieces(pieces.vocabulary_path())


def plain(own, text):
    """Best path by trying every piece at every place of the whole text, without cuts or automaton."""
    said = pieces.MARK + text.replace(" ", pieces.MARK) if text else ""
    best, via = [0.0], [None]
    for end in range(1, len(said) + 1):
        found = None
        for size in range(min(end, 16), 0, -1):
            if (known := own.plain.get(said[end - size : end])) and (found is None or best[end - size] + known[2] > found[0]):
                found = (best[end - size] + known[2], size, [known[0]])
        if said[end - 1] not in own.plain and (found is None or best[end - 1] + own.cost > found[0]):
            found = (best[end - 1] + own.cost, 1, own.uncovered(said[end - 1]))
        best.append(found[0])
        via.append(found[1:])
    out, at = [], len(said)
    while at:
        out = via[at][1] + out
        at -= via[at][0]
    return out


def test_against_plain_viterbi(own, docs):
    random.seed(6)
    texts = ["", " ", "  a  b\n\n c", "日本語 é ☃x", "\U0001f600 ok", "a" * 100, "\n", "▁x"] + [r["text"][:300] for r in docs.limit(60).collect()]
    texts += ["".join(random.choice("abthe \n☃é日.") for _ in range(random.randint(0, 40))) for _ in range(300)]
    for t in texts:
        assert own.encode(t) == plain(own, t), t
        assert own.decode(own.encode(t)) == t.replace(pieces.MARK, " ")


def test_against_the_library(own, docs):
    """The same vocabulary as a unigram model; the few pieces of score -1e9 are lifted, as its sums are in single precision."""
    pb = pytest.importorskip("sentencepiece.sentencepiece_model_pb2")
    import sentencepiece

    model = pb.ModelProto()
    model.ParseFromString(open(pieces.vocabulary_path(), "rb").read())
    model.trainer_spec.model_type = 1
    for p in model.pieces:
        p.score = max(p.score, -40_000.0)
    other = sentencepiece.SentencePieceProcessor(model_proto=model.SerializeToString())
    for r in docs.limit(150).collect():
        line = r["text"].split("\n")[0][:80]
        assert own.encode(line) == other.encode(line)


def test_tables(spark, small, docs, odd, none, own):
    rows = {r["doc_id"]: r for r in pieces.op10_piece_round_trip(spark, small).collect()}
    for r in docs.collect():
        got = rows[r["doc_id"]]
        assert got["round_trip"] and got["decoded_crc32"] == zlib.crc32(r["text"].encode()) and got["ids_crc32"] == zlib.crc32(own.packed(r["text"]))
    encoded = pieces.encode(odd)
    assert encoded.count() == odd.count()
    back = sorted((r["doc_id"] or 0, r["text"]) for r in pieces.decode(encoded).collect())
    assert back == sorted((r["doc_id"] or 0, r["text"] or "") for r in odd.collect())
    assert pieces.encode(none).count() == 0 and pieces.digests(none).count() == 0
