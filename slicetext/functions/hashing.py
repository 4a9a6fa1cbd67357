"""Where words go: slots, codes, bit positions.

All are expressions over disjoint hexadecimal digits of one MD5 sum, so a literal word
folds to literals (and prunes files), and any engine with MD5 gives the same numbers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _digits(word: Column, start: int, n: int) -> Column:
    return F.conv(F.substring(F.md5(word), start, n), 16, 10).cast("long")


def raw(word: Column) -> Column:
    """``(a, b)``: the numbers that slots and codes of any size are remainders of, from one MD5 sum."""
    return F.struct(_digits(word, 1, 8).alias("a"), _digits(word, 9, 8).alias("b"))


def slot(word: Column, n_slots: int | Column, fn: str = "md5") -> Column:
    """A slot from 0 to ``n_slots - 1``; ``fn='xxhash64'`` is faster and only Spark's."""
    raw = F.xxhash64(word) if fn == "xxhash64" else _digits(word, 1, 8)
    return F.pmod(raw, F.lit(n_slots) if isinstance(n_slots, int) else n_slots)


def code(word: Column, bits: int | Column) -> Column:
    """A hash code of ``bits`` bits that tells words of one slot apart."""
    size = F.lit(1 << bits) if isinstance(bits, int) else F.pow(F.lit(2), bits).cast("long")
    return F.pmod(_digits(word, 9, 8), size)


def joint(slots: Column, codes: Column, bits: int) -> Column:
    """Slot and code as one number: the slot of a directory ``2 ** bits`` times as large."""
    return slots * (1 << bits) + codes


def positions(word: Column, width: int, m: int) -> Column:
    """``m`` bit positions below ``width``; distinct if ``width`` is prime and ``m`` at most that."""
    start, step = F.pmod(_digits(word, 17, 8), F.lit(width)), F.pmod(_digits(word, 25, 8), F.lit(max(1, width - 1))) + 1
    return F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda i: F.pmod(start + i * step, F.lit(width)).cast("int"))


def fixed(word: Column, places: dict[str, int]) -> Column:
    """A given place for each of a few words, null for others: for worked examples."""
    pairs = [F.lit(x) for item in places.items() for x in item]
    return F.try_element_at(F.create_map(*pairs), word)


def cut_points(vocabulary: DataFrame, n_slots: int, accuracy: int = 10_000) -> list[str]:
    """``n_slots - 1`` words that cut a vocabulary into about equal ranges, in order.

    Ranks by number of the sorted words' prefixes: words are mapped to a number that
    keeps their order (six bytes), and approximate percentiles of it are the cuts.
    """
    at = [i / n_slots for i in range(1, n_slots)]
    if not at:
        return []
    number = F.conv(F.rpad(F.hex(F.substring(F.encode("word", "utf-8"), 1, 6)), 12, "0"), 16, 10).cast("long")
    cuts = vocabulary.agg(F.percentile_approx(number, at, accuracy)).first()[0] or []
    return sorted({bytes.fromhex(f"{c:012x}").rstrip(b"\x00").decode("utf-8", "ignore") for c in cuts})


def ordered_slot(word: Column, cuts: list[str]) -> Column:
    """A slot that keeps alphabetical (byte) order: how many cuts aren't above the word."""
    return F.size(F.filter(F.array(*map(F.lit, cuts)).cast("array<string>"), lambda c: c <= word)).cast("long")
