"""SentencePiece encoding and decoding by an Aho-Corasick automaton and one Viterbi pass.

The automaton over all pieces reports, for each character, the pieces that end there
(following output links, longest first); each match relaxes the best score at its end
from that at its start. A character that no piece of its own covers costs ten less
than the worst piece and becomes its UTF-8 bytes (byte fallback). Ties go to the
longer last piece. The score maximised is the sum of the vocabulary's own piece
scores, as in a unigram model of the same file: a file of merge ranks has no merges
replayed, which the library's merge encoder would do.

A text is cut before runs of spaces and around line feeds. No piece crosses such a cut
(checked when the vocabulary is loaded), so the cuts don't change the best path, and
chunks that recur are looked up.

Defined cases: null and empty texts have no ids; a text of any length is encoded whole
in memory proportional to its longest chunk; the visible space mark in a text decodes
to a space; repeated rows are encoded alike; columns besides the key and the text are
not read; an empty table gives an empty result.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import ahocorasick
import numpy as np
from slicetext import _tokenizer_assets
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicetext.functions.text import spread

MARK = "▁"
#: What an uncovered character costs below the worst piece.
PENALTY = 10.0
#: Chunks remembered in one worker, and the longest of them.
REMEMBERED, SHORT = 300_000, 48


class Pieces(dict):
    """A vocabulary with its automaton; as a dict, chunks with their packed ids."""

    def __init__(self, path: str):
        super().__init__()
        model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.names = [model.id_to_piece(i) for i in range(model.get_piece_size())]
        special = [model.is_control(i) or model.is_unknown(i) or model.is_unused(i) for i in range(len(self.names))]
        self.bytes = {int(self.names[i][1:-1], 16): i for i in range(len(self.names)) if model.is_byte(i)}
        self.unknown = model.unk_id()
        self.plain = {name: (i, len(name), model.get_score(i)) for i, name in enumerate(self.names) if not special[i] and not model.is_byte(i)}
        if any(re.search(f"[^{MARK}]{MARK}|\n", name) for name in self.plain):
            raise ValueError("a piece crosses a cut of the text")
        self.cost = min(score for _, _, score in self.plain.values()) - PENALTY
        self.automaton = ahocorasick.Automaton()
        for name, found in self.plain.items():
            self.automaton.add_word(name, found)
        self.automaton.make_automaton()
        values = {i: bytes([b]) for b, i in self.bytes.items()}
        self.spelled = [values.get(i, b"" if special[i] else name.encode()) for i, name in enumerate(self.names)]
        self.cut = re.compile(f"\n|{MARK}*[^{MARK}\n]+|{MARK}+")

    def uncovered(self, char: str) -> list[int]:
        return [self.bytes[b] for b in char.encode("utf-8", "surrogatepass")] if self.bytes else [self.unknown]

    def path(self, chunk: str) -> list[int]:
        """Ids of the best path through one chunk."""
        n, cost = len(chunk), self.cost
        best: list[float] = [0.0] * (n + 1)
        size, ids = [0] * (n + 1), [-1] * (n + 1)
        open_at, alone = 0, True

        def close(upto: int) -> None:
            """Positions after ``open_at`` and up to ``upto`` have no further matches to come."""
            for at in range(open_at + 1, upto + 1):
                best[at], size[at], ids[at] = best[at - 1] + cost, 1, -1

        for end, (piece, length, score) in self.automaton.iter(chunk):
            at = end + 1
            if at != open_at:
                if not alone and (size[open_at] == 0 or best[open_at - 1] + cost > best[open_at]):
                    best[open_at], size[open_at], ids[open_at] = best[open_at - 1] + cost, 1, -1
                close(at - 1)
                open_at, alone = at, False
            alone |= length == 1
            reached = best[at - length] + score
            if size[at] == 0 or reached > best[at] or reached == best[at] and length > size[at]:
                best[at], size[at], ids[at] = reached, length, piece
        if not alone and best[open_at - 1] + cost > best[open_at]:
            best[open_at], size[open_at], ids[open_at] = best[open_at - 1] + cost, 1, -1
        close(n)
        out: list[int] = []
        while n:
            out += [ids[n]] if ids[n] >= 0 else self.uncovered(chunk[n - 1])[::-1]
            n -= size[n]
        return out[::-1]

    def __missing__(self, chunk: str) -> bytes:
        found = np.array(self.path(chunk), np.uint32).tobytes()
        if len(chunk) <= SHORT:
            if len(self) >= REMEMBERED:
                self.clear()
            self[chunk] = found
        return found

    def packed(self, text: str | None) -> bytes:
        """Ids of a text as little-endian 32-bit numbers."""
        if not text:
            return b""
        return b"".join(map(self.__getitem__, self.cut.findall(MARK + text.replace(" ", MARK))))

    def encode(self, text: str | None) -> list[int]:
        return np.frombuffer(self.packed(text), np.uint32).tolist()

    def decode(self, ids: list[int]) -> str:
        """The text of ids; the space put before it is taken off, wrong bytes are replaced."""
        said = b"".join(map(self.spelled.__getitem__, ids)).decode("utf-8", "replace").replace(MARK, " ")
        return said[1:] if said.startswith(" ") else said


@lru_cache(maxsize=2)
def pieces(path: str) -> Pieces:
    return Pieces(path)


def vocabulary_path(name: str = "piece_bpe_32k.model") -> str:
    return _tokenizer_assets.path(name)


def encode(docs: DataFrame, path: str | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, ids)``: the ids of every text."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = pieces(path)
        for batch in batches:
            packed = [own.packed(t.as_py()) for t in batch.column(1)]
            ends = np.cumsum([0, *(len(p) // 4 for p in packed)], dtype=np.int32)
            ids = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.frombuffer(b"".join(packed), np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column(0), ids], ["k", "ids"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, ids array<int>").withColumnRenamed("k", key)


def decode(encoded: DataFrame, path: str | None = None, key: str = "doc_id", ids: str = "ids") -> DataFrame:
    """``(key, text)``: the text of every row of ids."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = pieces(path)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([own.decode(i.as_py() or []) for i in batch.column(1)], pa.string())], ["k", "text"])

    kind = encoded.schema[key].dataType.simpleString()
    return encoded.select(F.col(key).alias("k"), F.col(ids).alias("i")).mapInArrow(run, f"k {kind}, text string").withColumnRenamed("k", key)


def digests(docs: DataFrame, path: str | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, n_ids, ids_crc32, n_byte_ids, decoded_crc32, round_trip)``: both ways at once, without the ids."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = pieces(path)
        is_byte = np.zeros(len(own.names), bool)
        is_byte[list(own.bytes.values())] = True
        for batch in batches:
            rows = []
            for value in batch.column(1):
                said = value.as_py() or ""
                packed = own.packed(said)
                ids = np.frombuffer(packed, np.uint32)
                back = own.decode(ids.tolist())
                rows.append((len(ids), zlib.crc32(packed), int(is_byte[ids].sum()), zlib.crc32(back.encode()), back == said.replace(MARK, " ")))
            columns = list(zip(*rows, strict=True)) or [()] * 5
            kinds = [pa.int64()] * 4 + [pa.bool_()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, columns, kinds)], ["k", "n_ids", "ids_crc32", "n_byte_ids", "decoded_crc32", "round_trip"])

    kind = docs.schema[key].dataType.simpleString()
    made = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, n_ids long, ids_crc32 long, n_byte_ids long, decoded_crc32 long, round_trip boolean")
    return made.withColumnRenamed("k", key)


def op10_piece_round_trip(spark, sf_dir: str) -> DataFrame:
    return digests(spread(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))
