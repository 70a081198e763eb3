"""Bit sequences as ``ARRAY<BIGINT>`` columns, with built-in functions only.

Word 0 holds the first 64 positions; inside a word the first position is the most significant bit, so a left shift moves a
mark at position i + n to position i. ``nbits`` is the number of valid positions; bits behind it are padding and always 0.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = 64


def n_words(nbits: int) -> int:
    return -(-nbits // WORD)


def _long(value: int) -> Column:
    return F.lit(value - (1 << 64) if value >> 63 else value).cast("long")


def constant(bits: int, nbits: int) -> Column:
    """Words of a Python integer whose most significant of ``nbits`` bits is position 1."""
    pad = n_words(nbits) * WORD - nbits
    value = bits << pad
    return F.array(*[_long(value >> WORD * (n_words(nbits) - 1 - i) & (1 << WORD) - 1) for i in range(n_words(nbits))])


def valid(nbits: int) -> Column:
    """All valid positions."""
    return constant((1 << nbits) - 1, nbits)


def band(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))


def bor(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseOR(y))


def bnot(a: Column, nbits: int) -> Column:
    """Complement inside the valid positions."""
    return band(F.transform(a, lambda x: F.bitwise_not(x)), valid(nbits))


def lshift(a: Column, n: int, nbits: int, fill: int = 0) -> Column:
    """Shift by ``n`` positions to the left; the last min(n, nbits) valid positions become ``fill``.

    The engine takes shift counts modulo 64, so whole words move by index and a remainder of 0 takes no second word.
    """
    words, whole, rest = n_words(nbits), n // WORD, n % WORD

    def word(i):
        return F.coalesce(F.get(a, i), F.lit(0).cast("long"))

    index = F.sequence(F.lit(0), F.lit(words - 1))
    if rest:
        moved = F.transform(index, lambda i: F.shiftleft(word(i + whole), rest).bitwiseOR(F.shiftrightunsigned(word(i + whole + 1), WORD - rest)))
    else:
        moved = F.transform(index, lambda i: word(i + whole))
    if fill:
        moved = bor(moved, constant((1 << min(n, nbits)) - 1, nbits))
    return moved


def popcount(a: Column) -> Column:
    """Number of marked positions, as a bigint."""
    return F.aggregate(a, F.lit(0).cast("long"), lambda n, x: n + F.bit_count(x).cast("long"))


def positions(a: Column) -> Column:
    """Marked positions, from 1, as an array."""
    each = F.transform(
        a,
        lambda x, i: F.transform(
            F.filter(F.sequence(F.lit(0), F.lit(WORD - 1)), lambda b: F.getbit(x, F.lit(WORD - 1) - b) == 1), lambda b: (i * WORD + b + 1).cast("long")
        ),
    )
    return F.flatten(each)


def to_bitstring(a: Column, nbits: int) -> Column:
    """Positions as a string of 0 and 1."""
    return F.substring(F.array_join(F.transform(a, lambda x: F.lpad(F.bin(x), WORD, "0")), ""), 1, nbits)


def from_bitstring(text: str) -> Column:
    return constant(int(text or "0", 2), len(text)) if text else F.array().cast("array<bigint>")
