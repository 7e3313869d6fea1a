"""Bitmap arithmetic on BIGINT columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed value: bias of the lowest unset bit as an estimate of log2 of the number of keys.
PHI = 0.77351
MAX_BITS = 62


def checked_bits(length: int) -> int:
    if not 1 <= length <= MAX_BITS:
        raise ValueError(f"bitmaps have 1 to {MAX_BITS} bits")
    return length


def rho(y: Column, length: int) -> Column:
    """Position of the least significant 1, at most ``length - 1``; so is that of zero."""
    return F.least(F.bit_count(F.bitwise_not(y).bitwiseAND(y - 1)), F.lit(length - 1)).cast("int")


def lowest_zero(bits: Column) -> Column:
    """Position of the lowest unset bit: the number of trailing ones."""
    return F.bit_count(bits.bitwiseAND(F.bitwise_not(bits + 1))).cast("int")


def one_bit(position: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), position)
