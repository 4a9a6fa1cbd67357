"""Design parameters of an index."""

from __future__ import annotations

from dataclasses import dataclass, replace
from math import log

#: Methods by name; `signature` ones set m bits a word, `posting` ones one.
ROWS, CODED, SLICES, SINGLE, DOUBLE, EXACT = "rows", "coded_rows", "slices", "single", "double", "exact_word"
SIGNATURE, POSTING = (ROWS, SLICES), (SINGLE, DOUBLE, EXACT)


@dataclass(frozen=True)
class Design:
    """Sizes in bytes but for ``width`` (bits of a signature) and ``code_bits``."""

    width: int = 997
    m: int = 9
    slots: int = 32_000
    code_bits: int = 8
    posting_bucket: int = 68
    record_bucket: int = 24
    pointer: int = 4
    page: int = 1024
    byte_bits: int = 8
    #: The rejected alternative: records hold the word itself (mean length), not a pointer to it.
    inline_word: int = 0

    def __post_init__(self):
        if min(self.width, self.m, self.slots, self.pointer, self.page, self.byte_bits) < 1 or self.code_bits < 0:
            raise ValueError("sizes must be positive")
        if self.m > self.width:
            raise ValueError("a word can't set more bits than a signature has")
        if self.bucket_capacity < 1:
            raise ValueError("a postings bucket must hold a pointer besides its link")

    @property
    def bucket_capacity(self) -> int:
        """Unit pointers in a postings bucket, one pointer being its link."""
        return (self.posting_bucket - self.pointer) // self.pointer

    def record_bits(self, exact: bool = False) -> int:
        """Bits of an intermediate record: code and head of a chain, and for exact words where the word stands."""
        extra = (self.inline_word or self.pointer) if exact else 0
        return (self.pointer + extra) * self.byte_bits + self.code_bits

    def records_capacity(self, exact: bool = False) -> int:
        """Whole records in an intermediate bucket."""
        n = (self.record_bucket - self.pointer) * self.byte_bits // self.record_bits(exact)
        if n < 1:
            raise ValueError("an intermediate bucket must hold a record besides its link")
        return n

    def optimal_m(self, vocab: float) -> float:
        """Bits a word that make a signature of ``vocab`` words half full."""
        return self.width * log(2) / vocab

    def with_optimal_m(self, vocab: float) -> Design:
        return replace(self, m=min(self.width, max(1, round(self.optimal_m(vocab)))))

    def joint(self) -> Design:
        """The one-level design with the same postings: slot and code as one number."""
        return replace(self, slots=self.slots << self.code_bits, code_bits=0)
