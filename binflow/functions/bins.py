"""Ranges of vertex ids: bins, blocks, chunks; all widths are powers of two, so an id's range is a shift away."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def shift_of(width: int) -> int:
    """The shift that stands for a division by ``width``."""
    if width < 1 or width & (width - 1):
        raise ValueError("a width must be a power of two")
    return width.bit_length() - 1


def bin_of(ids: Column | str, width: int) -> Column:
    """The range that an id lies in."""
    return F.shiftright(ids, shift_of(width))


def offset_in(ids: Column | str, width: int) -> Column:
    """The place of an id in its range."""
    return (F.col(ids) if isinstance(ids, str) else ids).bitwiseAND(width - 1)


def bin_width(cache_words: int, sharers: int = 1) -> int:
    """The widest power-of-two slice of one-word values that fits in each sharer's part of a cache."""
    if cache_words < sharers or sharers < 1:
        raise ValueError("every sharer needs room for a word")
    return 1 << ((cache_words // sharers).bit_length() - 1)


def bin_width_of(cache_words: str, sharers: str) -> Column:
    """``bin_width`` of two columns."""
    return F.expr(f"shiftleft(1L, length(bin({cache_words} div {sharers})) - 1)")


def bin_count(n: int, width: int) -> int:
    return -(-n // width)


# A bijective mix of [0, 2**31 - 1): an affine step and a fifth power modulo the prime (5 doesn't divide p - 1).
PRIME, FACTOR, ADD = 2147483647, 48271, 11


def mixed(x: Column, factor: int = FACTOR, add: int = ADD) -> Column:
    """Pseudo-random bijection of ids below the prime, the same in any SQL engine with 64-bit integers."""
    y = F.pmod(x * factor + add, F.lit(PRIME))
    y2 = F.pmod(y * y, F.lit(PRIME))
    y4 = F.pmod(y2 * y2, F.lit(PRIME))
    return F.pmod(y4 * y, F.lit(PRIME))


def mixed_sql(x: str, factor: int = FACTOR, add: int = ADD) -> str:
    """The same in DuckDB."""
    y = f"((({x}) * {factor} + {add}) % {PRIME})"
    y2 = f"(({y} * {y}) % {PRIME})"
    return f"((({y2} * {y2}) % {PRIME}) * {y} % {PRIME})"
