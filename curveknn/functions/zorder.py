"""Bit-interleaved keys as Column expressions: most significant bit first, the first axis most significant in each bit group."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = 62

_SPREAD2 = [(16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)]


def _spread2(c: Column) -> Column:
    for by, mask in _SPREAD2:
        c = c.bitwiseOR(F.shiftleft(c, by)).bitwiseAND(F.lit(mask))
    return c


def _or(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a.bitwiseOR(b), parts)


def fits(d: int, bits: int) -> bool:
    return d * bits <= WORD


def encode(cols: list[Column], bits: int) -> Column:
    """Key of up to 62 bits as a long."""
    d = len(cols)
    if not fits(d, bits):
        raise ValueError(f"{d} axes of {bits} bits need words; use key()")
    cols = [c.cast("long") for c in cols]
    if d == 1:
        return cols[0]
    if d == 2:
        return F.shiftleft(_spread2(cols[0]), 1).bitwiseOR(_spread2(cols[1]))
    return _or([F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1)), b * d + d - 1 - axis) for axis, c in enumerate(cols) for b in range(bits)])


def encode_words(cols: list[Column], bits: int) -> list[Column]:
    """The key cut into longs of 62 bits, the first one most significant (the last one is filled up with zero bits)."""
    cols = [c.cast("long") for c in cols]
    order = [(axis, b) for b in range(bits - 1, -1, -1) for axis in range(len(cols))]
    words = []
    for at in range(0, len(order), WORD):
        part = order[at : at + WORD]
        words.append(_or([F.shiftleft(F.shiftright(cols[axis], b).bitwiseAND(F.lit(1)), WORD - 1 - i) for i, (axis, b) in enumerate(part)]))
    return words


def key(cols: list[Column], bits: int) -> Column:
    """A sortable key: a long where it fits, else a struct of longs, which Spark orders word by word."""
    if fits(len(cols), bits):
        return encode(cols, bits)
    return F.struct(*[w.alias(f"w{i}") for i, w in enumerate(encode_words(cols, bits))])


def decode(z: Column, d: int, bits: int) -> list[Column]:
    return [_or([F.shiftleft(F.shiftright(z, b * d + d - 1 - axis).bitwiseAND(F.lit(1)), b) for b in range(bits)]) for axis in range(d)]


def encode_int(cells: list[int] | tuple[int, ...], bits: int) -> int:
    """The same key as a Python integer of any width."""
    z = 0
    for b in range(bits - 1, -1, -1):
        for c in cells:
            z = z << 1 | (c >> b & 1)
    return z
