"""Occurrence signatures as native columns.

A signature marks which characters occur, and how often up to a cap.  One edit changes at most two of its bits, so a pair
within ``k`` edits differs in ``2 k`` bits at most.  Case is folded for A-Z only: a Unicode ``upper`` may turn one character
into two and would break that bound.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

LOWER, UPPER, DIGITS = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"


def fold(s: Column) -> Column:
    return F.translate(s, LOWER, UPPER)


def _count(s: Column, c: str) -> Column:
    return F.length(s) - F.length(F.replace(s, F.lit(c), F.lit("")))


def _occurrences(s: Column, low: str, high: str, apart: int, cap: int, shift: int) -> Column:
    """One pass over the characters: the character ``low`` + i has bit ``apart * i``, and bits ``shift`` further for each
    occurrence more, up to ``cap`` of them."""
    base = ord(low)
    rest = sum(1 << (shift * j) for j in range(cap - 1))  # all but the last bit of a character

    def step(seen: Column, c: Column) -> Column:
        mark = F.when(c.between(low, high), F.call_function("shiftleft", F.lit(1).cast("bigint"), F.ascii(c) * apart - base * apart)).otherwise(F.lit(0).cast("bigint"))
        again = F.shiftleft(seen.bitwiseAND(mark * F.lit(rest).cast("bigint")), shift)
        return seen.bitwiseOR(mark) if cap == 1 else seen.bitwiseOR(mark).bitwiseOR(again)

    return F.aggregate(F.split(s, ""), F.lit(0).cast("bigint"), step)


def digit_signature(s: Column, cap: int = 3) -> Column:
    """``cap`` bits for each digit, bit ``cap * d + j`` set if d occurs more than j times; INT up to cap 3, else BIGINT (cap 6
    at most).  Other characters are ignored."""
    if not 1 <= cap <= 6:
        raise ValueError("cap must be 1 to 6")
    out = _occurrences(s, "0", "9", cap, cap, 1)
    return out.cast("int") if cap <= 3 else out


def letter_word(s: Column, word: int) -> Column:
    folded, out = fold(s), F.lit(0).cast("bigint")
    for c, letter in enumerate(UPPER):
        out = out.bitwiseOR(F.when(_count(folded, letter) > word, F.lit(1 << c).cast("bigint")).otherwise(F.lit(0).cast("bigint")))
    return out


def letter_signature(s: Column, cap: int = 2) -> Column:
    """Word ``j`` marks the letters that occur more than ``j`` times: one BIGINT (26 bits a word) for cap 1 or 2, an array of
    INT beyond."""
    if cap < 1:
        raise ValueError("cap must be positive")
    if cap <= 2:
        return _occurrences(fold(s), "A", "Z", 1, cap, 26)
    return F.array(*[letter_word(s, j).cast("int") for j in range(cap)])


def mixed_signature(s: Column, alpha_cap: int = 2, digit_cap: int = 3) -> Column:
    return F.struct(digit_signature(s, digit_cap).alias("num"), letter_signature(s, alpha_cap).alias("alpha"))


def signature(s: Column, kind: str, cap: int | None = None) -> Column:
    if kind == "digits":
        return digit_signature(s, cap or 3)
    if kind == "letters":
        return letter_signature(s, cap or 2)
    if kind == "mixed":
        return mixed_signature(s, cap or 2)
    raise ValueError(f"unknown kind {kind}")


def diff_bits(a: Column, b: Column, kind: str = "letters", wide: bool = False) -> Column:
    """Differing bits of two signatures of one kind; ``wide`` for letter signatures that are arrays."""
    if kind == "mixed":
        return diff_bits(a["num"], b["num"], "digits") + diff_bits(a["alpha"], b["alpha"], "letters", wide)
    if wide:
        return F.aggregate(F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda x, y: x + y)
    return F.bit_count(a.bitwiseXOR(b))


def common_bits(a: Column, b: Column, kind: str = "letters") -> Column:
    """Bits that two signatures share: at most the characters that both strings hold, up to the cap."""
    if kind == "mixed":
        return common_bits(a["num"], b["num"], "digits") + common_bits(a["alpha"], b["alpha"], "letters")
    return F.bit_count(a.bitwiseAND(b))


@F.pandas_udf(IntegerType())
def diff_bits_loop(pairs: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
    """The same number by clearing the lowest one bit until none is left: as many rounds as there are ones.  For
    comparison only."""
    for a, b in pairs:
        left = a.to_numpy(np.int64) ^ b.to_numpy(np.int64)
        n = np.zeros(len(left), np.int32)
        while left.any():
            n += left != 0
            left = left & (left - 1)
        yield pd.Series(n)


def two_sided_excess(a: Column, b: Column) -> Column:
    """max of the ones of either side alone: at most ``k`` within ``k`` edits, a sharper test than ``2 k`` in all."""
    return F.greatest(F.bit_count(a.bitwiseAND(F.bitwise_not(b))), F.bit_count(b.bitwiseAND(F.bitwise_not(a))))


def signature_flags(s: Column, cap: int = 2) -> Column:
    """Spare-bit facts, kept out of the bit count: a letter occurs more than ``cap`` times; two neighbours are equal.  The
    second may change by itself in one edit, so that it would break the bound of two bits."""
    folded = fold(s)
    many = F.lit(False)
    for letter in UPPER:
        many = many | (_count(folded, letter) > cap)
    return F.struct(many.alias("over_cap"), folded.rlike(r"(.)\1").alias("equal_neighbours"))


SIGNATURE_BYTES = {"digits": 4, "letters": 8, "mixed": 12}
