"""A quality classifier: a linear-chain conditional random field over the lines of a text.

Each line is bad or good. Its potential is a sum of weights of quantised features of
the line and of the lines before and after; a 2 x 2 table weighs neighbouring labels.
Forward-backward gives each line's marginal of being good, and a document's score is
their mean weighted by line length in bytes (plus one, so an empty line counts).

Training takes at most ``MAX_DOCS`` labelled documents, those of smallest hash, and of
these, in that order, whole ones that together have at most ``MAX_LINES`` lines:
documented bounds that don't grow with the input. An id counts once, with the text of
smallest hash. Their lines carry the document's label; weights maximise the conditional
likelihood less a ridge. Features are small integers a line, made on the executors; only
those of the sample reach the driver.

Defined cases: null and empty texts are one empty line and get its score; a text of any
length is scored whole; repeated documents score alike, repeated labels are averaged
and null ones ignored; without labels of both kinds the model has no weights and every
score is a half; a null id has no label; extra columns are not read; empty tables give
empty results.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicetext.functions.text import spread
from slicetext.llm.common import begins, freed, settle

#: Labelled documents that training reads at most.
MAX_DOCS = 4000
#: Lines that training reads at most; a document that would exceed them is passed over.
MAX_LINES = 1_000_000
#: Score from which a document is predicted good.
THRESHOLD = 0.7
STEPS, RIDGE = 120, 1e-4

UPPER = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = b"abcdefghijklmnopqrstuvwxyz" + bytes(range(128, 256))
DIGIT, SYMBOL, BANG, BAR, STOP = b"0123456789", b"#*$%&<>{}[]\\/@=+_~^", b"!", b"|", b".,;:?"
SHARE = np.array([0.001, 0.02, 0.05, 0.1, 0.2, 0.4, 0.7])
LENGTH = np.array([1, 8, 24, 64, 160, 400, 1000])
N_BINS = 8
#: Quantised features of one line; a line's potential uses its own and both neighbours'.
FEATURES = ("length", "upper", "lower", "digit", "symbol", "bang", "bar", "stop", "repeats", "word length", "shape", "seen")
N_OWN = len(FEATURES)
#: One slot is for the missing neighbour at either end.
N_WEIGHTS = 3 * N_OWN * N_BINS + 3


def line_features(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """``(n_lines, N_OWN)`` quantised features and the lines' lengths in bytes plus one."""
    raw = (text or "").encode("utf-8", "surrogatepass").split(b"\n")
    rows, seen = [], set()
    for line in raw:
        n, words = len(line), line.split()
        k = len(words)
        again = line in seen
        seen.add(line)
        rows.append((
            n, n - len(line.translate(None, UPPER)), n - len(line.translate(None, LOWER)), n - len(line.translate(None, DIGIT)), n - len(line.translate(None, SYMBOL)),
            line.count(BANG), line.count(BAR), n - len(line.translate(None, STOP)), k, len(set(words)), (line[:1] in (b"", b" ") or line[0] in LOWER) + 2 * (line[-1:] in (b".", b"?", b'"')), again and k > 0,
        ))
    x = np.array(rows, np.float64)
    size = np.maximum(x[:, 0], 1)
    out = np.empty((len(rows), N_OWN), np.uint8)
    out[:, 0] = np.searchsorted(LENGTH, x[:, 0], side="right")
    for i in range(1, 8):
        out[:, i] = np.searchsorted(SHARE, x[:, i] / size, side="right")
    count = np.maximum(x[:, 8], 1)
    out[:, 8] = np.searchsorted(SHARE, np.where(x[:, 8] > 0, 1 - x[:, 9] / count, 0), side="right")
    out[:, 9] = np.minimum(N_BINS - 1, x[:, 0] / count // 2)
    out[:, 10] = x[:, 10]
    out[:, 11] = x[:, 11]
    return out, x[:, 0] + 1


def slots(own: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """``(n_lines, 3 * N_OWN)`` weight numbers of lines whose chains begin at ``starts``."""
    base = own.astype(np.int32) + N_BINS * np.arange(N_OWN, dtype=np.int32)
    first = np.zeros(len(own), bool)
    first[starts] = True
    last = np.roll(first, -1)
    if len(last):
        last[-1] = True
    before = np.roll(base, 1, axis=0) + N_OWN * N_BINS
    after = np.roll(base, -1, axis=0) + 2 * N_OWN * N_BINS
    before[first] = 3 * N_OWN * N_BINS
    after[last] = 3 * N_OWN * N_BINS + 1
    return np.concatenate([base, before, after], axis=1)


def marginals(logit: np.ndarray, starts: np.ndarray, lengths: np.ndarray, pair: np.ndarray, pairs: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Each line's chance of being good, and if asked the expected counts of label pairs.

    All chains advance together, longest first, so that step ``t`` works on the chains
    that still have a line ``t``.
    """
    order = np.argsort(-lengths, kind="stable")
    starts, lengths = starts[order], lengths[order]
    top = np.maximum(logit, 0)
    near = np.stack([np.exp(-top), np.exp(logit - top)], axis=1)
    step = np.exp(pair - pair.max())
    ahead, behind = np.empty_like(near), np.ones_like(near)
    active = np.searchsorted(-lengths, -np.arange(1, (lengths[0] if len(lengths) else 0) + 1), side="right")
    for t, n in enumerate(active):
        at = starts[:n] + t
        now = near[at] if t == 0 else (ahead[at - 1] @ step) * near[at]
        ahead[at] = now / now.sum(axis=1, keepdims=True)
    for t in range(len(active) - 1, 0, -1):
        at = starts[: active[t]] + t
        back = (behind[at] * near[at]) @ step.T
        behind[at - 1] = back / back.sum(axis=1, keepdims=True)
    both = ahead * behind
    good = both[:, 1] / both.sum(axis=1)
    expected = np.zeros((2, 2))
    if pairs:
        inner = np.ones(len(logit), bool)
        inner[starts] = False
        at = np.flatnonzero(inner)
        joint = ahead[at - 1][:, :, None] * step * (near[at] * behind[at])[:, None, :]
        expected = (joint / joint.sum(axis=(1, 2), keepdims=True)).sum(axis=0)
    return good, expected


@dataclass(frozen=True)
class Model:
    weights: np.ndarray
    pair: np.ndarray

    def scores(self, texts: list[str | None]) -> np.ndarray:
        """Length-weighted mean marginals of whole texts."""
        if not texts:
            return np.zeros(0)
        found = [line_features(t) for t in texts]
        lengths = np.array([len(w) for _, w in found])
        starts = np.cumsum(lengths) - lengths
        weight = np.concatenate([w for _, w in found])
        good, _ = marginals(self.weights[slots(np.concatenate([o for o, _ in found]), starts)].sum(axis=1), starts, lengths, self.pair)
        return np.clip(np.add.reduceat(good * weight, starts) / np.add.reduceat(weight, starts), 0, 1)


def train(features: list[np.ndarray], labels: list[int], steps: int = STEPS, ridge: float = RIDGE) -> Model:
    """Weights that maximise the mean log-likelihood a line, by adaptive gradient steps."""
    weights, pair = np.zeros(N_WEIGHTS), np.zeros((2, 2))
    if len(set(labels)) < 2:
        return Model(weights, pair)
    lengths = np.array([len(f) for f in features])
    starts = np.cumsum(lengths) - lengths
    at = slots(np.concatenate(features), starts)
    y = np.repeat(np.array(labels, np.float64), lengths)
    each = 1 / np.repeat(lengths, lengths)
    inner = np.ones(len(y), bool)
    inner[starts] = False
    whole = np.array([[sum(n - 1 for n, v in zip(lengths, labels, strict=True) if v == 0), 0], [0, sum(n - 1 for n, v in zip(lengths, labels, strict=True) if v == 1)]], np.float64)
    moved, moved_pair = np.zeros_like(weights), np.zeros_like(pair)
    speed, speed_pair = np.zeros_like(weights), np.zeros_like(pair)
    for n in range(1, steps + 1):
        good, expected = marginals(weights[at].sum(axis=1), starts, lengths, pair, pairs=True)
        slope = np.bincount(at.ravel(), np.repeat((y - good) * each, at.shape[1]), N_WEIGHTS) / len(labels) - ridge * weights
        slope_pair = (whole - expected) / max(1, inner.sum()) - 0.05 * pair
        rate = 0.15 * (1 - 0.9 * n / steps)
        for value, mean, square, g in ((weights, moved, speed, slope), (pair, moved_pair, speed_pair, slope_pair)):
            mean += 0.1 * (g - mean)
            square += 0.01 * (g * g - square)
            value += rate * (mean / (1 - 0.9**n)) / (np.sqrt(square / (1 - 0.99**n)) + 1e-8)
    return Model(weights, pair)


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", max_docs: int = MAX_DOCS, max_lines: int = MAX_LINES) -> Model:
    """A model of at most ``max_docs`` of the documents that ``labels`` names, with at most ``max_lines`` lines."""
    known = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull()).groupBy(F.col(key).alias("k")).agg((F.avg(label) >= 0.5).cast("int").alias("y"))
    chosen = known.orderBy(F.xxhash64("k"), "k").limit(max_docs)

    @freed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begins("line_crf")
        for batch in batches:
            for low in range(0, batch.num_rows, 512):
                part = batch.slice(low, 512)
                made = [line_features(t.as_py())[0] for t in part.column(2)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([m.tobytes() for m in made], pa.binary()), pa.array(map(len, made), pa.int64()), part.column(3)], ["k", "h", "f", "n", "y"])

    kind = docs.schema[key].dataType.simpleString()
    texts = docs.select(F.col(key).alias("k"), F.xxhash64(text).alias("h"), F.col(text).alias("t")).join(F.broadcast(chosen), "k")  # at most max_docs rows
    made = texts.select("k", "h", "t", "y").mapInArrow(run, f"k {kind}, h long, f binary, n long, y int")
    made = settle(made.groupBy("k").agg(F.min_by(F.struct("f", "n", "y"), F.struct("h", "n")).alias("x")).select("k", "x.*"))
    taken, total = [], 0
    for r in made.select("k", "n").orderBy(F.xxhash64("k"), "k").collect():  # at most max_docs rows
        if total + r["n"] <= max_lines:
            taken.append(r["k"])
            total += r["n"]
    taken = made.sparkSession.createDataFrame([(k,) for k in taken], f"k {kind}")
    rows = made.join(F.broadcast(taken), "k").select("k", "f", "y").collect()  # at most max_lines lines
    rows.sort(key=lambda r: r["k"])
    return train([np.frombuffer(bytes(r["f"]), np.uint8).reshape(-1, N_OWN) for r in rows], [r["y"] for r in rows])


def score(docs: DataFrame, model: Model, text: str = "text", into: str = "score") -> DataFrame:
    """``docs`` with the score of every text in a column ``into``, any such column replaced."""
    rest = [c for c in docs.columns if c != into]
    at = rest.index(text)

    @freed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begins("line_crf")
        for batch in batches:
            for low in range(0, batch.num_rows, 512):
                part = batch.slice(low, 512)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(model.scores(part.column(at).to_pylist()))], [*rest, into])

    schema = docs.select(*rest).schema.add(into, "double")
    return docs.select(*rest).mapInArrow(run, schema)


def fold(key: str, n: int):
    """The remainder by which folds are cut: CRC-32 of the id as text, modulo ``n``."""
    return F.crc32(F.col(key).cast("string")) % n


def op7_line_crf_quality(spark, sf_dir: str) -> DataFrame:
    docs = spread(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(fold("doc_id", 4) != 2)
    held = F.coalesce(fold("doc_id", 4) == 2, F.lit(False)).alias("held_out")
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", held, "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
