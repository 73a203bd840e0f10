"""Bitmaps of up to 63 positions as BIGINT columns: every step is a built-in expression inside generated code.

Position p is bit p - 1. The sign bit stays clear, so that no step overflows.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from gapseq.gaps import GapWindow

USABLE = 63
FULL = (1 << USABLE) - 1


def shifted(bits: Column, by: int) -> Column:
    """Bits moved to later positions; shifts that leave the word give nothing, as the engine would wrap them round."""
    if by <= 0:
        return bits
    if by >= USABLE:
        return F.lit(0).cast("bigint")
    return F.shiftleft(bits, by).bitwiseAND(F.lit(FULL))


def after_first(bits: Column) -> Column:
    """All positions after the first set one; none where none is set."""
    return F.when(bits == 0, F.lit(0).cast("bigint")).otherwise(F.bitwise_not(bits.bitwiseXOR(bits - 1)).bitwiseAND(F.lit(FULL)))


def advance(bits: Column, window: GapWindow) -> Column:
    """Where the next element may stand: the union of shifts by min + 1 to max + 1, in steps that double."""
    if window.max is None:
        return shifted(after_first(bits), window.min)
    reach = shifted(bits, window.min + 1)
    span, total = 1, min(window.max, USABLE) - window.min + 1
    while span < total:
        step = min(span, total - span)
        reach = reach.bitwiseOR(shifted(reach, step))
        span += step
    return reach


def has(bits: Column) -> Column:
    return bits != 0


def positions(bits: Column) -> Column:
    """The set positions, counted from 1."""
    return F.filter(F.sequence(F.lit(1), F.lit(USABLE)), lambda p: F.call_function("shiftright", bits, p - 1).bitwiseAND(F.lit(1)) == 1)
