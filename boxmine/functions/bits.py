"""Bit sets over several BIGINT columns, WORD bits in each, so that Spark's native bit_and and bit_or work on them."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = 62


def n_words(bits: int) -> int:
    return max(1, -(-bits // WORD))


def names(bits: int, prefix: str = "s") -> list[str]:
    return [f"{prefix}{i}" for i in range(n_words(bits))]


def to_words(mask: int, bits: int) -> list[int]:
    return [(mask >> (WORD * i)) & ((1 << WORD) - 1) for i in range(n_words(bits))]


def from_words(words: Iterable[int]) -> int:
    return sum(w << (WORD * i) for i, w in enumerate(words))


def set_bit(bit: Column, word: int) -> Column:
    """The word's value of a set that has just this bit."""
    return F.when(F.floor(bit / WORD) == word, F.call_function("shiftleft", F.lit(1).cast("bigint"), (bit % WORD).cast("int"))).otherwise(F.lit(0).cast("bigint"))


def moved(mask: Column, to: Column, word: int) -> Column:
    """The word's value of the set that a mask of a word becomes when its first bit goes to this place."""
    by = to - word * WORD
    up = F.call_function("shiftleft", mask, by.cast("int")).bitwiseAND(F.lit((1 << WORD) - 1).cast("bigint"))
    return F.when((by >= 0) & (by < WORD), up).when((by < 0) & (by > -WORD), F.call_function("shiftrightunsigned", mask, (-by).cast("int"))).otherwise(F.lit(0).cast("bigint"))


def has_bit(words: list[Column], bit: Column) -> Column:
    word = words[0] if len(words) == 1 else F.element_at(F.array(*words), (F.floor(bit / WORD) + 1).cast("int"))
    return F.getbit(word, (bit % WORD).cast("int")) == 1


def contains(words: list[str], need: list[str]) -> Column:
    """Do the words hold all bits of need?"""
    out = None
    for w, k in zip(words, need, strict=True):
        test = F.col(w).bitwiseAND(F.col(k)) == F.col(k)
        out = test if out is None else out & test
    return out


def of_ids(ids: Column, word: int) -> Column:
    """The word's value of the set of all bits in an array."""
    return F.aggregate(ids, F.lit(0).cast("bigint"), lambda a, b: a.bitwiseOR(set_bit(b, word)))


def ids_of(mask: Column, size: int) -> Column:
    """Places of the ones of a BIGINT mask."""
    return F.filter(F.sequence(F.lit(0), F.lit(size - 1)), lambda i: F.getbit(mask, i) == 1)


def members(mask: int) -> list[int]:
    out = []
    while mask:
        low = mask & -mask
        out.append(low.bit_length() - 1)
        mask ^= low
    return out
