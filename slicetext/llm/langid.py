"""Language identification by unigrams whose segmentations are summed out.

For every language a piece of a fixed public vocabulary has a probability, and a word
is produced by any sequence of pieces that spells it. The forward algorithm sums over
all of them; a text's likelihood is the product over its words, and the posterior with
the languages' shares of all training rows as prior gives prediction and score. Piece
probabilities come from expectation-maximisation on the words of the training texts,
with the same lattice (forward and backward) giving expected counts. The vocabulary
itself isn't trained.

A word is a run of letters, lower-cased, with the vocabulary's space mark before it; a
character that no piece covers alone has a fixed small probability of its own. Pieces
end where an automaton finds them, and all words of a batch advance together. Words
recur, so their likelihoods are kept, up to a bound.

At most ``MAX_DOCS`` documents of each language are read in training, those of smallest
hash, and of these, in that order, whole ones of at most ``MAX_CHARS`` characters
together: documented bounds; an id counts once in a language, with the text of smallest
hash. The prior counts all rows, read or not. All of every text read is used, in training
and in scoring.

Defined cases: null texts and those without a letter are ``und`` with score 0; with no
training rows every text is; words of any length are scored whole (scaled, or in
logarithms, so that they don't underflow); repeated rows score alike; a null id is kept; extra columns are not read.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field, replace
from functools import lru_cache
from itertools import chain

import ahocorasick
import numpy as np
from slicetext import _tokenizer_assets
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slicetext.functions.text import spread
from slicetext.llm.common import begins, freed, keeps, settle

MARK = "▁"
#: Above the length of any piece.
LONGEST = 256
#: Runs of word characters; those that aren't letters (½, ², Ⅷ) are taken out of the few runs that have some.
RUN = re.compile(r"[^\W\d_]+")
UNKNOWN = "und"
#: Training documents of a language.
MAX_DOCS = 400
#: Characters of a language's training documents together; one that would exceed them is passed over.
MAX_CHARS = 8_000_000
#: Hash ranges, as bits, that are counted to find where a language's first documents end.
PART_BITS = 10
ROUNDS, PSEUDO = 4, 0.02
#: Chance of a character that no piece covers, and the scale of a character, which keeps sums in range.
STRANGE, SCALE = 1e-7, 16.0
#: Words whose likelihoods a worker keeps; words longer than this aren't kept.
REMEMBERED, SHORT = 100_000, 40
#: Lattice nodes handled at once.
NODES = 20_000


def vocabulary_path(name: str = "piece_bpe_32k.model") -> str:
    return _tokenizer_assets.path(name)


def words_of(text: str) -> list[str]:
    """The runs of letters of a text, lower-cased."""
    found = RUN.findall(text.lower())
    if all(map(str.isalpha, found)):
        return found
    return [w for run in found for w in "".join(c if c.isalpha() else " " for c in run).split()]


@lru_cache(maxsize=2)
def automaton(path: str) -> tuple[ahocorasick.Automaton, int]:
    """The pieces that words can use, each with its number times ``LONGEST`` plus its length, and how many there are."""
    model = sentencepiece.SentencePieceProcessor(model_file=path)
    names = sorted({p for p in (model.id_to_piece(i) for i in range(model.get_piece_size())) if p.removeprefix(MARK).isalpha() or p == MARK})
    names = [p for p in names if p == p.lower()]
    found = ahocorasick.Automaton()
    for i, name in enumerate(names):
        found.add_word(name, i * LONGEST + len(name))
    found.make_automaton()
    return found, len(names)


@dataclass
class Lattice:
    """Edges of the segmentations of some words, sorted by how far into its word each ends."""

    first: np.ndarray  # node of each word's start; its end is `last`
    last: np.ndarray
    source: np.ndarray
    target: np.ndarray
    piece: np.ndarray
    cuts: np.ndarray  # where edges of the next end depth begin

    @classmethod
    def of(cls, words: list[str], path: str) -> Lattice:
        pieces, n = automaton(path)
        said = "\n".join(MARK + word for word in words)  # a node is a place in this text; line feeds part the words
        sizes = np.fromiter(map(len, words), np.int64, len(words)) + 1
        first = np.cumsum(sizes + 1) - sizes - 1
        last = first + sizes
        found = np.fromiter(chain.from_iterable(pieces.iter(said)), np.int64).reshape(-1, 2)
        alone = np.zeros(len(said), bool)
        alone[last[:-1]] = True
        alone[found[found[:, 1] % LONGEST == 1, 0]] = True
        strange = np.flatnonzero(~alone)
        found = np.concatenate([found, np.stack([strange, np.full(len(strange), n * LONGEST + 1)], axis=1)])
        ends, targets = found[:, 0], found[:, 0] + 1
        source, piece = targets - found[:, 1] % LONGEST, found[:, 1] // LONGEST
        depths = ends - first[np.searchsorted(first, ends, side="right") - 1] if len(words) else ends
        order = np.lexsort((targets, depths))
        cuts = np.searchsorted(depths[order], np.arange(depths.max(initial=-1) + 2))
        return cls(first, last, source[order], targets[order], piece[order], cuts)

    def forward(self, chance: np.ndarray) -> np.ndarray:
        """``(nodes, languages)`` scaled sums over all ways to each node; ``chance`` is ``(edges, languages)``."""
        ways = np.zeros((int(self.last.max(initial=-1)) + 1, chance.shape[1]))
        ways[self.first] = 1
        for low, high in zip(self.cuts, self.cuts[1:], strict=False):
            target = self.target[low:high]
            at = np.flatnonzero(np.r_[True, target[1:] != target[:-1]])
            ways[target[at]] = np.add.reduceat(ways[self.source[low:high]] * chance[low:high], at, axis=0)
        return ways

    def backward(self, chance: np.ndarray) -> np.ndarray:
        ways = np.zeros((int(self.last.max(initial=-1)) + 1, chance.shape[1]))
        ways[self.last] = 1
        for low, high in reversed(list(zip(self.cuts, self.cuts[1:], strict=False))):
            np.add.at(ways, self.source[low:high], ways[self.target[low:high]] * chance[low:high])
        return ways

    def forward_log(self, chance: np.ndarray) -> np.ndarray:
        """``forward`` for one word of any length: logarithms of the sums, from logarithms of chances."""
        ways = np.full((int(self.last[0]) + 1, chance.shape[1]), -np.inf)
        ways[0] = 0
        for low, high in zip(self.cuts, self.cuts[1:], strict=False):
            ways[self.target[low]] = np.logaddexp.reduce(ways[self.source[low:high]] + chance[low:high], axis=0)
        return ways

    def backward_log(self, chance: np.ndarray) -> np.ndarray:
        ways = np.full((int(self.last[0]) + 1, chance.shape[1]), -np.inf)
        ways[-1] = 0
        for low, high in reversed(list(zip(self.cuts, self.cuts[1:], strict=False))):
            source = self.source[low:high]
            ways[source] = np.logaddexp(ways[source], ways[self.target[low:high]] + chance[low:high])
        return ways

    def scaled(self, table: np.ndarray) -> np.ndarray:
        """Chances of the edges, a power of ``SCALE`` larger for each character."""
        return table[self.piece] * (SCALE ** (self.target - self.source))[:, None]


def chunks(words: list[str], size: int = NODES) -> Iterator[list[str]]:
    held, nodes = [], 0
    for word in words:
        held.append(word)
        nodes += len(word) + 2
        if nodes >= size:
            yield held
            held, nodes = [], 0
    if held:
        yield held


#: Characters of a word up to which scaled sums stay in range; a longer word is summed by itself, in logarithms.
SPAN = 160


@dataclass
class Model:
    """Languages, log shares of the sample, and a table of piece chances: ``(pieces + 1, languages)``.

    ``shares`` are the log shares of all training rows, which predictions take as prior;
    they are those of the sample where the model was trained on all rows.
    """

    langs: list[str]
    prior: np.ndarray
    table: np.ndarray
    path: str
    shares: np.ndarray | None = None
    known: dict[str, int] = field(default_factory=dict, repr=False)
    values: np.ndarray | None = field(default=None, repr=False)

    def __post_init__(self) -> None:
        if self.shares is None:
            self.shares = self.prior

    def likelihoods(self, words: list[str]) -> np.ndarray:
        """``(words, languages)`` log-likelihoods of whole words, all segmentations summed."""
        out, at = np.zeros((len(words), len(self.langs))), [i for i, w in enumerate(words) if len(w) <= SPAN]
        done = 0
        for some in chunks([words[i] for i in at]):
            lattice = Lattice.of(some, self.path)
            ways = np.log(np.maximum(lattice.forward(lattice.scaled(self.table))[lattice.last], 1e-300))
            out[at[done : done + len(some)]] = ways - np.log(SCALE) * (lattice.last - lattice.first)[:, None]
            done += len(some)
        if len(at) < len(words):
            logs = np.log(self.table)
            for i in {*range(len(words))}.difference(at):
                lattice = Lattice.of([words[i]], self.path)
                out[i] = lattice.forward_log(logs[lattice.piece])[-1]
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        if not self.langs:
            return [UNKNOWN] * len(texts), [0.0] * len(texts)
        found = [words_of(t) if t else [] for t in texts]
        if len(self.known) > REMEMBERED or self.values is None:
            self.known, self.values = {}, np.zeros((0, len(self.langs)))
        base, known = len(self.known), self.known
        fresh = list({w for ws in found for w in ws}.difference(known))
        known.update(zip(fresh, range(base, base + len(fresh)), strict=True))
        self.values = values = np.concatenate([self.values, self.likelihoods(fresh)])
        langs, scores = [], []
        for ws in found:
            if not ws:
                langs.append(UNKNOWN)
                scores.append(0.0)
                continue
            total = self.shares + values[np.fromiter(map(known.__getitem__, ws), np.int64, len(ws))].sum(axis=0)
            best = int(total.argmax())
            langs.append(self.langs[best])
            scores.append(float(1 / np.exp(total - total[best]).sum()))
        if any(len(w) > SHORT for w in fresh):  # long words aren't kept
            self.known, self.values = {}, None
        return langs, scores


def train(texts: list[tuple[str, str]], path: str, rounds: int = ROUNDS) -> Model:
    """A model of ``(language, text)`` rows."""
    langs = sorted({lang for lang, _ in texts})
    rows = Counter(lang for lang, _ in texts)
    words = [Counter() for _ in langs]
    for lang, text in texts:
        words[langs.index(lang)].update(words_of(text))
    every = sorted(set().union(*words)) if langs else []
    _, n = automaton(path)
    table = np.full((n + 1, len(langs)), 1 / n)
    table[n] = STRANGE
    lattices = [(Lattice.of(some, path), np.array([[c[w] for c in words] for w in some], np.float64)) for some in chunks([w for w in every if len(w) <= SPAN])]
    long = [(Lattice.of([w], path), np.array([c[w] for c in words], np.float64)) for w in every if len(w) > SPAN]
    for _ in range(rounds if langs else 0):
        counts = np.full((n + 1, len(langs)), PSEUDO)
        for lattice, seen in lattices:
            chance = lattice.scaled(table)
            ahead, behind = lattice.forward(chance), lattice.backward(chance)
            per = seen / np.maximum(ahead[lattice.last], 1e-300)
            of = np.searchsorted(lattice.first, lattice.source, side="right") - 1
            expected = ahead[lattice.source] * chance * behind[lattice.target] * per[of]
            for j in range(len(langs)):
                counts[:, j] += np.bincount(lattice.piece, expected[:, j], n + 1)
        logs = np.log(table) if long else table
        for lattice, seen in long:
            chance = logs[lattice.piece]
            ahead, behind = lattice.forward_log(chance), lattice.backward_log(chance)
            expected = np.exp(ahead[lattice.source] + chance + behind[lattice.target] - ahead[-1]) * seen
            for j in range(len(langs)):
                counts[:, j] += np.bincount(lattice.piece, expected[:, j], n + 1)
        table = counts / counts[:n].sum(axis=0)
        table[n] = STRANGE
    prior = np.log(np.array([rows[lang] for lang in langs], np.float64) / max(1, sum(rows.values()))) if langs else np.zeros(0)
    return Model(langs, prior, table, path)


def fit(docs: DataFrame, path: str | None = None, key: str = "doc_id", text: str = "text", lang: str = "lang", max_docs: int = MAX_DOCS, max_chars: int = MAX_CHARS) -> Model:
    """A model of at most ``max_docs`` documents of each language that have a text, of ``max_chars`` together."""
    named = docs.select(F.col(key).alias("k"), F.col(lang).alias("g"), F.col(text).alias("t")).where("k is not null and g is not null")
    named = named.withColumn("h", F.xxhash64("k")).withColumn("part", F.shiftrightunsigned("h", 64 - PART_BITS))
    before = F.sum("n").over(Window.partitionBy("g").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    named = named.withColumn("taught", F.col("t").isNotNull())
    sizes = named.groupBy("g", "part").agg(F.count("*").alias("n"), F.count_if("taught").alias("rows"))
    named = named.drop("t", "taught")
    parts = sizes.withColumn("before", before)  # at most 2 ** PART_BITS rows a language
    parts = parts.where(F.coalesce("before", F.lit(0)) < max_docs).select("g", "part")
    order = Window.partitionBy("g").orderBy("part", "h", "k")
    chosen = named.join(F.broadcast(parts), ["g", "part"]).withColumn("n", F.row_number().over(order)).where(F.col("n") <= max_docs).select("k", "g").distinct()
    texts = docs.select(F.col(key).alias("k"), F.col(lang).alias("g"), F.col(text).alias("t")).where("t is not null").join(F.broadcast(chosen), ["k", "g"])
    texts = settle(texts.groupBy("k", "g").agg(F.min_by("t", F.struct(F.xxhash64("t"), "t")).alias("t")))
    taken, total = [], Counter()
    for r in texts.select("k", "g", F.length("t").alias("n")).orderBy("g", F.xxhash64("k"), "k").collect():  # at most max_docs rows a language
        if total[r["g"]] + r["n"] <= max_chars:
            taken.append((r["k"], r["g"]))
            total[r["g"]] += r["n"]
    taken = texts.sparkSession.createDataFrame(taken, texts.select("k", "g").schema)
    rows = texts.join(F.broadcast(taken), ["k", "g"]).select("g", "t", "k").collect()  # at most max_chars characters a language
    model = train([(r["g"], r["t"]) for r in sorted(rows, key=lambda r: (r["k"], r["g"], r["t"]))], path or vocabulary_path())
    automaton.cache_clear()  # predictions have theirs in the workers
    of = {r["g"]: r["n"] for r in sizes.groupBy("g").agg(F.sum("rows").alias("n")).collect()}  # a row a language
    known = np.array([of[g] for g in model.langs], np.float64)
    return replace(model, shares=np.log(known / max(1.0, known.sum())))


def predict(docs: DataFrame, model: Model, text: str = "text", into: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """``docs`` with language and score of every whole text; columns of those names are replaced."""
    rest = [c for c in docs.columns if c not in into]
    at = rest.index(text)

    @freed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begins("langid")
        own = _own(model)
        for batch in batches:
            for low in range(0, batch.num_rows, 512):
                part = batch.slice(low, 512)
                langs, scores = own.predict(part.column(at).to_pylist())
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*rest, *into])

    return docs.select(*rest).mapInArrow(run, docs.select(*rest).schema.add(into[0], "string").add(into[1], "double"))


_kept: dict[str, tuple[bytes, Model]] = {}


def _forget() -> None:
    _kept.clear()
    automaton.cache_clear()


def _own(model: Model) -> Model:
    """The worker's copy of a model, with the words it has met in earlier tasks."""
    keeps("langid", _forget)
    mark = model.table.tobytes() + model.shares.tobytes()
    if "model" not in _kept or _kept["model"][0] != mark:
        _kept["model"] = (mark, model)
    return _kept["model"][1]


def op8_segmentation_language(spark, sf_dir: str) -> DataFrame:
    fold = F.crc32(F.col("doc_id").cast("string")) % 3
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = fit(docs.where(fold != 1))
    found = predict(spread(docs.select("doc_id", "text")), model)
    return found.select("doc_id", F.coalesce(fold == 1, F.lit(False)).alias("held_out"), "lang_pred", "score")
