"""Quality rules on repetition inside a text, from its suffix array over words.

Suffixes of all texts of a batch are sorted together by refining groups that share
their first 1, 2, 4, ... words; a word counts as another one in each text, so nothing
matches across texts. A suffix's deepest interval of the longest-common-prefix array
has the larger of its two neighbouring values, and the substring of that length from
the suffix is the longest one from there that recurs: every maximal repeat is such a
substring at each of its occurrences. So the union of those spans of ``MIN_WORDS`` or
more words is the union of the spans of all maximal repeats, their longest is the
longest repeat, and both are limited. :func:`maximal_repeats` lists the repeats of one
text interval by interval.

The limits were chosen on labelled documents that pass the base rule: of 3,330 good and
301 bad ones, repeats of nine or more words cover over a tenth of 18 and 6 (0.5 and 2 %),
the best such ratio; longer repeats alone tell them no further apart.

Defined cases: null and empty texts have no words, fail the base rule and aren't kept;
texts of any length are processed whole (a batch holds at least one text and otherwise
at most ``BATCH_WORDS`` words); repeated rows get the same figures; a null id is kept;
extra columns are not read; an empty table gives an empty result.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicetext.functions.text import spread

#: Words of a repeat that counts for the method, the share of words that such repeats may cover, and the longest allowed.
MIN_WORDS, MAX_COVERED, MAX_REPEAT = 9, 0.10, 30
#: The base rule's windows.
WINDOW = 5
BATCH_WORDS = 400_000
SYMBOLS = b"#*$%&|<>"


@dataclass
class Suffixes:
    """The suffix array of some word sequences laid end to end, and its prefix lengths.

    ``prefix[j]`` is how many words the suffixes at ``order[j - 1]`` and ``order[j]``
    share (0 where it is below ``least``), ``reach[i]`` the most that the suffix at
    word ``i`` shares with any other.
    """

    order: np.ndarray
    prefix: np.ndarray
    reach: np.ndarray

    @classmethod
    def of(cls, ids: np.ndarray, lengths: np.ndarray, least: int = 1) -> Suffixes:
        n = len(ids)
        if not n:
            return cls(*(np.zeros(0, np.int64) for _ in range(3)))
        text = np.repeat(np.arange(len(lengths)), lengths)
        stop = np.repeat(np.cumsum(lengths), lengths)
        keys = text * (int(ids.max()) + 1) + ids
        order = np.argsort(keys, kind="stable")
        small = np.int32 if n < 2**31 else np.int64  # a copy of the ranks is kept for each doubling
        rank, slots, key, k = np.empty(n, small), np.arange(n), keys[order], 1
        levels: list[tuple[int, np.ndarray]] = []
        here = order
        while True:
            begins = np.r_[True, key[1:] != key[:-1]]
            group = np.maximum.accumulate(np.where(begins, np.arange(len(key)), 0))
            rank[here] = slots[group]
            levels.append((k, rank.copy()))
            tied = ~(begins & np.r_[begins[1:], True])
            slots, here = slots[tied], here[tied]
            if not len(slots):
                break
            further = here + k
            inside = further < stop[here]
            follow = np.where(inside, rank[np.minimum(further, n - 1)].astype(np.int64) + 1, 0)
            key = rank[here].astype(np.int64) * (n + 1) + follow
            sort = np.argsort(key, kind="stable")
            key, here = key[sort], here[sort]
            order[slots] = here
            k *= 2
        prefix = np.zeros(n, np.int64)
        base = max((i for i, (k, _) in enumerate(levels) if k <= max(1, least)), default=0)
        at = 1 + np.flatnonzero(levels[base][1][order[1:]] == levels[base][1][order[:-1]])
        a, b, shared = order[at - 1], order[at], np.zeros(len(at), np.int64)
        for k, known in reversed(levels):
            x, y = a + shared, b + shared
            fits = (x + k <= stop[a]) & (y + k <= stop[b])
            same = fits & (known[np.minimum(x, n - 1)] == known[np.minimum(y, n - 1)])
            shared[same] += k
        prefix[at] = np.where(shared >= least, shared, 0)
        reach = np.empty(n, np.int64)
        reach[order] = np.maximum(prefix, np.r_[prefix[1:], 0])
        return cls(order, prefix, reach)


def maximal_repeats(words: list, min_words: int = MIN_WORDS) -> list[tuple[int, list[int]]]:
    """``(length, places)`` of the maximal repeats of one text, longest first.

    The intervals of the prefix array are closed from a stack; one whose occurrences all
    follow the same word could be extended to the left and isn't maximal.
    """
    known: dict = {}
    ids = np.array([known.setdefault(w, len(known)) for w in words], np.int64)
    if not len(ids):
        return []
    found = Suffixes.of(ids, np.array([len(ids)]))
    order, prefix = found.order.tolist(), [*found.prefix.tolist(), 0]
    out: list[tuple[int, list[int]]] = []
    open_: list[tuple[int, int]] = []
    for j in range(1, len(prefix)):
        left = j - 1
        while open_ and open_[-1][0] > prefix[j]:
            length, left = open_.pop()
            places = sorted(order[left:j])
            if length >= min_words and len({words[p - 1] if p else None for p in places} if places[0] else {0, 1}) > 1:
                out.append((length, places))
        if prefix[j] and (not open_ or open_[-1][0] < prefix[j]):
            open_.append((prefix[j], left))
    return sorted(out, key=lambda r: (-r[0], r[1]))


def _covered(reach: np.ndarray, span: np.ndarray | int, least: int) -> np.ndarray:
    """Which words lie in a span of those suffixes that reach ``least`` words."""
    at = np.flatnonzero(reach >= least)
    change = np.zeros(len(reach) + 1, np.int64)
    np.add.at(change, at, 1)
    np.add.at(change, at + (span if isinstance(span, int) else span[at]), -1)
    return np.cumsum(change[:-1]) > 0


def measure(texts: list[str | None], min_words: int = MIN_WORDS) -> list[tuple]:
    """``(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, covered_words, longest_repeat)`` of each text."""
    numbers: defaultdict = defaultdict(count().__next__)
    parts, plain = [], []
    for text in texts:
        raw = (text or "").encode("utf-8", "surrogatepass")
        words = raw.split()
        chars = len(text or "") - (len(raw) - len(raw.translate(None, b" \t\n\x0b\x0c\r")))
        lines = [line for line in raw.split(b"\n") if line.strip()] if b"\n" in raw else []
        plain.append((len(words), chars, len(raw) - len(raw.translate(None, SYMBOLS)), len(lines) - len(set(lines))))
        parts.append(np.fromiter(map(numbers.__getitem__, words), np.int64, len(words)))
    lengths = np.array([len(p) for p in parts])
    if not lengths.sum():
        return [(*p, 0, 0, 0) for p in plain]
    reach = Suffixes.of(np.concatenate(parts), lengths, min(WINDOW, min_words)).reach
    windows, covered = _covered(reach, WINDOW, WINDOW), _covered(reach, reach, min_words)
    out, at = [], 0
    for (n, *rest), low in zip(plain, np.cumsum(lengths) - lengths, strict=True):
        at = low + n
        out.append((n, *rest, int(windows[low:at].sum()), int(covered[low:at].sum()), int(reach[low:at].max(initial=0))))
    return out


def figures(docs: DataFrame, min_words: int = MIN_WORDS, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The key with the figures of :func:`measure` for every whole text."""
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "covered_words", "longest_repeat"]

    def groups(values: list[str | None]) -> Iterator[list[str | None]]:
        held, size = [], 0
        for value in values:
            held.append(value)
            size += len(value or "") // 5
            if size >= BATCH_WORDS:
                yield held
                held, size = [], 0
        yield held

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [r for some in groups(batch.column(1).to_pylist()) for r in measure(some, min_words)]
            columns = list(zip(*rows, strict=True)) or [()] * len(names)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in columns)], ["k", *names])

    kind = docs.schema[key].dataType.simpleString()
    made = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, " + ", ".join(f"{n} long" for n in names))
    return made.withColumnRenamed("k", key)


def judged(docs: DataFrame, min_words: int = MIN_WORDS, max_covered: float = MAX_COVERED, max_repeat: int = MAX_REPEAT, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``figures`` with ``base_failed`` and ``kept``."""
    found = figures(docs, min_words, key, text)
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    fair = (F.col("covered_words") <= max_covered * F.col("n_words")) & (F.col("longest_repeat") <= max_repeat)
    return found.withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & fair)


def op3_suffix_repetition(spark, sf_dir: str) -> DataFrame:
    return judged(spread(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))
