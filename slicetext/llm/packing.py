"""Best-fit packing of documents into sequences by a grouping genetic algorithm.

Every text becomes ids and one end id; longer ones are cut at ``capacity``. What is
left to decide is bin packing of piece lengths, and since a length is at most
``capacity``, the whole instance is a table of how many pieces have each length: at
most ``capacity`` numbers for a corpus of any size. A chromosome is a list of runs, a
run being a bin's contents (a few lengths) and how many bins are filled alike, so its
size is bounded too.

Crossover injects one parent's well-filled bins whole, takes from the other parent the
bins that still find all their pieces (bins with pieces used twice go), and places the
displaced pieces again, largest first, each bin completed by the best fit: an exact
single, an exact pair, else the largest that fits. Mutation dissolves the worst bins
and some others. Islands evolve in tasks of their own, every one through at least one
generation of crossovers an epoch; after each epoch the elite of each moves to the next,
at least once. A run ends then when the lower bound is met, or else when epochs are used
up; seeds are fixed, so a lost task evolves the same again. Among packings of equally
many sequences the one with the larger mean square of fillings wins.

The winning runs give each (length, rank) its sequence and offset. Ranks come from two
levels (length and hash range): a length has a range for every ``ROWS`` of its pieces, or
of more pieces where that would make over ``RANGES`` of them, so no length is numbered in
one task and the table of their counts stays bounded.

Defined cases: null and empty texts are one end id; a text of any length is encoded
whole; repeated rows are pieces of their own; a null id is kept; an empty table gives
an empty result; other columns are not read.
"""

from __future__ import annotations

import pickle
import random
import re
import zlib
from array import array
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pandas as pd
from slicetext import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from slicetext.functions.text import spread
from slicetext.llm.common import begins, freed, keeps, settle

CAPACITY = 2048
END = 0
#: Pieces of a hash range, and about how many ranges there are at most.
ROWS, RANGES = 4096, 1 << 17
ISLANDS, EPOCHS, GENERATIONS, POPULATION = 6, 3, 4, 6

#: Letters and numbers below U+0250 as the vocabulary's pattern has them, its contractions and its white space.
LETTERS = "A-Za-zªµºÀ-ÖØ-öø-ɏ"
NUMBERS = "0-9²³¹¼½¾"
BLANK = "\t-\r\x20\x85\xa0"
PLAIN = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{LETTERS}]+|[{NUMBERS}]|[^{BLANK}{LETTERS}{NUMBERS}]+")
#: Characters below U+0250 that are still there in lower case; the dotted capital i and some African and Azerbaijani capitals aren't.
NEAR = "".join(re.escape(chr(c)) for c in range(0x250) if max(chr(c).lower()) < "\u0250")
#: What the shortcut leaves to the tokenizer: other characters, and its special tokens in any case.
OTHER = re.compile(f"[^{NEAR}]|(?i:<\\|(?:start|end)oftext\\|>)")
REMEMBERED, SHORT = 300_000, 48
#: The character that byte-level vocabularies write for each byte: its own where it is printable, else the next from 256 on.
PRINTED = [*range(33, 127), *range(161, 173), *range(174, 256)]
BYTES = {b: b for b in PRINTED} | {b: 256 + i for i, b in enumerate(sorted({*range(256)} - {*PRINTED}))}


class Words(dict):
    """A word vocabulary's ids; as a dict, words with their packed ids."""

    def __init__(self, path: str):
        super().__init__()
        self.tokenizer = Tokenizer.from_file(path)
        self.merge = self.tokenizer.model.tokenize

    def __missing__(self, word: str) -> bytes:
        spelled = word if word.isalnum() and word.isascii() else word.encode().decode("latin-1").translate(BYTES)
        found = array("I", [t.id for t in self.merge(spelled)]).tobytes()
        if len(word) <= SHORT:
            if len(self) >= REMEMBERED:
                self.clear()
            self[word] = found
        return found

    def packed(self, text: str | None) -> bytes:
        """Ids of a text as little-endian 32-bit numbers; words are looked up where that is the same."""
        if not text:
            return b""
        if OTHER.search(text):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32).tobytes()
        return b"".join(map(self.__getitem__, PLAIN.findall(text.lower())))


@lru_cache(maxsize=2)
def words(path: str) -> Words:
    return Words(path)


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    return _tokenizer_assets.path(name)


def tokenized(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, piece, start, length, ids_crc32)`` for every piece of every text."""
    path = path or vocabulary_path()

    @freed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begins("packing")
        keeps("packing", words.cache_clear)
        own = words(path)
        end = np.array([END], np.uint32).tobytes()
        for batch in batches:
            at, rows = [], []
            for i, value in enumerate(batch.column(1)):
                ids = own.packed(value.as_py()) + end
                for piece, start in enumerate(range(0, len(ids) // 4, capacity)):
                    part = ids[4 * start : 4 * (start + capacity)]
                    at.append(i)
                    rows.append((piece, start, len(part) // 4, zlib.crc32(part)))
            columns = list(zip(*rows, strict=True)) or [()] * 4
            kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at, pa.int64())), *map(pa.array, columns, kinds)], ["k", "piece", "start", "length", "ids_crc32"])

    kind = docs.schema[key].dataType.simpleString()
    made = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, piece int, start long, length long, ids_crc32 long")
    return made.withColumnRenamed("k", key)


# --- the packing itself -------------------------------------------------------

Run = tuple[tuple[int, ...], int]


def lower_bound(counts: np.ndarray) -> int:
    """Bins that any packing needs: by volume, and by pieces too large to share a bin (for every threshold)."""
    capacity = len(counts) - 1
    sizes = np.arange(capacity + 1)
    volume = int((counts * sizes).sum())
    best = -(-volume // capacity)
    total, mass = np.cumsum(counts), np.cumsum(counts * sizes)
    for k in range(1, capacity // 2 + 1):
        alone = int(total[capacity] - total[capacity - k])
        half = int(total[capacity - k] - total[capacity // 2])
        room = half * capacity - int(mass[capacity - k] - mass[capacity // 2])
        small = int(mass[capacity // 2] - mass[k - 1])
        best = max(best, alone + half + max(0, -(-(small - room) // capacity)))
    return best


def _complete(left: np.ndarray, room: int, rng: random.Random, loose: float) -> list[int]:
    """Lengths that best fill ``room`` from what is ``left``."""
    taken: list[int] = []
    while room > 0:
        if left[room] > 0:
            taken.append(room)
            left[room] -= 1
            break
        stock = left[: room + 1] > 0
        pair = stock[1:room] & stock[room - 1 : 0 : -1]
        if room % 2 == 0 and room >= 2 and left[room // 2] < 2:
            pair[room // 2 - 1] = False
        if (fit := np.flatnonzero(pair)).size:
            a = int(fit[-1 if rng.random() >= loose else rng.randrange(fit.size)]) + 1
            taken += [a, room - a]
            left[a] -= 1
            left[room - a] -= 1
            break
        fit = np.flatnonzero(stock)
        if not fit.size:
            break
        a = int(fit[-1 if rng.random() >= loose else rng.randrange(fit.size)])
        taken.append(a)
        left[a] -= 1
        room -= a
    return taken


def best_fit(left: np.ndarray, rng: random.Random, loose: float = 0.0) -> list[Run]:
    """Runs that hold all pieces ``left`` (which is used up), largest first."""
    runs: list[Run] = []
    capacity, at = len(left) - 1, len(left) - 1
    while True:
        while at > 0 and left[at] <= 0:
            at -= 1
        if at <= 0:
            return runs
        left[at] -= 1
        content = sorted([at, *_complete(left, capacity - at, rng, loose)])
        need: dict[int, int] = {}
        for length in content:
            need[length] = need.get(length, 0) + 1
        more = min(int(left[length]) // n for length, n in need.items())
        for length, n in need.items():
            left[length] -= n * more
        runs.append((tuple(content), 1 + more))


def merit(runs: list[Run], capacity: int) -> tuple[float, float]:
    """Fewer bins first; then the mean square of their filling."""
    bins = sum(n for _, n in runs)
    return -bins, sum(n * (sum(c) / capacity) ** 2 for c, n in runs) / max(1, bins)


def _take(runs: list[Run], left: np.ndarray) -> list[Run]:
    """As many bins of each run as still find all their pieces."""
    out: list[Run] = []
    for content, n in runs:
        need: dict[int, int] = {}
        for length in content:
            need[length] = need.get(length, 0) + 1
        fits = min(n, *(int(left[length]) // k for length, k in need.items()))
        if fits > 0:
            for length, k in need.items():
                left[length] -= k * fits
            out.append((content, fits))
    return out


def cross(one: list[Run], other: list[Run], counts: np.ndarray, rng: random.Random) -> list[Run]:
    capacity, left = len(counts) - 1, counts.copy()
    full = [r for r in one if sum(r[0]) >= 0.98 * capacity]
    part = [r if rng.random() < 0.5 else (r[0], rng.randint(0, r[1])) for r in full if rng.random() < 0.7]
    child = _take([r for r in part if r[1]], left)
    child += _take([r for r in sorted(other, key=lambda r: -sum(r[0])) if sum(r[0]) >= 0.98 * capacity or rng.random() < 0.5], left)
    return child + best_fit(left, rng, rng.choice((0.0, 0.1, 0.5)))


def mutate(runs: list[Run], counts: np.ndarray, rng: random.Random) -> list[Run]:
    capacity, left = len(counts) - 1, counts.copy()
    stay = [(c, n if rng.random() < 0.85 else rng.randint(0, n)) for c, n in runs if sum(c) == capacity or rng.random() < 0.3]
    return (kept := _take([r for r in stay if r[1]], left)) + best_fit(left, rng, rng.choice((0.0, 0.3, 1.0))) if stay else best_fit(left, rng, 0.3)


@dataclass(frozen=True)
class Evolved:
    """The best packing of an island or of all, and what led to it."""

    runs: list[Run]
    crossings: int
    greedy: int  # bins of plain best fit
    epochs: int = 1

    def bins(self) -> int:
        return sum(n for _, n in self.runs)


def evolve(counts: np.ndarray, guests: list[list[Run]], seed: int, goal: int, generations: int = GENERATIONS, size: int = POPULATION) -> Evolved:
    """The best packing after some generations on one island; one at least, however good the first is."""
    rng, capacity = random.Random(seed), len(counts) - 1
    people = [best_fit(counts.copy(), rng), *guests]
    greedy = sum(n for _, n in people[0])
    while len(people) < size:
        people.append(best_fit(counts.copy(), rng, rng.choice((0.02, 0.1, 0.3))))
    crossings = 0
    rank = lambda runs: merit(runs, capacity)
    people.sort(key=rank, reverse=True)
    for _ in range(max(1, generations)):
        born = []
        for _ in range(size // 2):
            a, b = sorted(rng.sample(range(len(people)), 2))
            child = cross(people[a], people[b], counts, rng)
            crossings += 1
            born.append(mutate(child, counts, rng) if rng.random() < 0.3 else child)
        people = sorted(people + born, key=rank, reverse=True)[:size]
        if -rank(people[0])[0] <= goal:
            break
    return Evolved(people[0], crossings, greedy)


def pack(spark: SparkSession, counts: np.ndarray, islands: int = ISLANDS, epochs: int = EPOCHS) -> Evolved:
    """The best packing of ``counts[length]`` pieces that the islands find, after one migration at least."""
    goal = lower_bound(counts)
    capacity = len(counts) - 1
    if not counts.any():
        return Evolved([], 0, 0)
    elite: list[list[Run]] = []
    crossings = greedy = 0
    for epoch in range(max(2, epochs)):

        def island(batches: Iterator[pd.DataFrame], elite=elite, epoch=epoch) -> Iterator[pd.DataFrame]:
            for batch in batches:
                for i in batch["id"]:
                    guests = [elite[i], elite[(i - 1) % len(elite)]] if elite else []
                    yield pd.DataFrame({"island": [i], "found": [pickle.dumps(evolve(counts, guests, 1000 * epoch + int(i), goal))]})

        rows = spark.range(0, islands, 1, islands).mapInPandas(island, "island long, found binary").orderBy("island").collect()  # one bounded row an island
        found = [pickle.loads(bytes(r["found"])) for r in rows]
        elite = [f.runs for f in found]
        crossings += sum(f.crossings for f in found)
        greedy = min(f.greedy for f in found)
        if epoch and -max(merit(r, capacity) for r in elite)[0] <= goal:
            break
    return Evolved(max(elite, key=lambda r: merit(r, capacity)), crossings, greedy, epoch + 1)


def places(runs: list[Run]) -> np.ndarray:
    """Rows (length, first rank, first sequence, pieces a bin, offset, gap) sorted by length and rank.

    Ranks of a length from the first on belong to consecutive sequences of a run,
    ``pieces a bin`` to each, ``gap`` (the length) apart from ``offset`` on.
    """
    used: dict[int, int] = {}
    rows, sequence = [], 0
    for content, n in runs:
        offset = 0
        for length in sorted(set(content)):
            k = content.count(length)
            rows.append((length, used.get(length, 0), sequence, k, offset))
            used[length] = used.get(length, 0) + k * n
            offset += k * length
        sequence += n
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def packed(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The pieces of ``tokenized`` with ``sequence_id`` and ``offset``."""
    spark = docs.sparkSession
    pieces = settle(tokenized(docs, capacity, path, key, text))
    counts = np.zeros(capacity + 1, np.int64)
    for row in pieces.groupBy("length").agg(F.count("*").alias("n")).collect():  # at most one row a length
        counts[row["length"]] = row["n"]
    table = places(pack(spark, counts).runs)
    starts = (table[:, 0] << 48) + table[:, 1]

    each = max(ROWS, -(-int(counts.sum()) // RANGES))
    subs = F.element_at(F.lit([-(-int(n) // each) or 1 for n in counts]), F.col("length").cast("int") + 1)
    pieces = pieces.withColumn("sub", F.pmod(F.xxhash64(key, "piece", "ids_crc32"), subs).cast("int"))
    ranges = pieces.groupBy("length", "sub").agg(F.count("*").alias("n"))  # at most RANGES + capacity rows
    before = Window.partitionBy("length").orderBy("sub").rowsBetween(Window.unboundedPreceding, -1)
    first = ranges.select("length", "sub", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    within = Window.partitionBy("length", "sub").orderBy(key, "piece", "start", "ids_crc32")
    ranked = pieces.withColumn("rank", F.row_number().over(within) - 1).join(F.broadcast(first), ["length", "sub"])
    ranked = ranked.select(key, "piece", "start", "length", "ids_crc32", (F.col("first") + F.col("rank")).alias("rank"))

    @freed
    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = batch.column(3).to_numpy(), batch.column(5).to_numpy()
            row = table[np.searchsorted(starts, (length << 48) + rank, side="right") - 1].reshape(-1, 5)
            since = rank - row[:, 1]
            sequence, offset = row[:, 2] + since // row[:, 3], row[:, 4] + since % row[:, 3] * length
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(5)), pa.array(sequence), pa.array(offset)], [*batch.schema.names[:5], "sequence_id", "offset"])

    kind = docs.schema[key].dataType.simpleString()
    return ranked.mapInArrow(place, f"{key} {kind}, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def op2_genetic_packing(spark, sf_dir: str) -> DataFrame:
    return packed(spread(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))
