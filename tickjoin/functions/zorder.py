"""Interleaved position keys as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Masks that spread the low 16 bits of a number to even places, by shift.
_SPREAD = ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555))


def spread(v: Column) -> Column:
    """Bits of a number below 2^16 at the even places of a long."""
    v = v.cast("long")
    for by, mask in _SPREAD:
        v = (v.bitwiseOR(F.shiftleft(v, by))).bitwiseAND(F.lit(mask).cast("long"))
    return v


def interleave(cx: Column, cy: Column) -> Column:
    return spread(cx).bitwiseOR(F.shiftleft(spread(cy), 1))


def cell(v: Column, low: float, side: float, bits: int) -> Column:
    """Number of the cell of 2^bits over [low, low + side], clipped at the borders."""
    n = 1 << bits
    return F.least(F.greatest(F.floor((v - F.lit(float(low))) * (n / side)), F.lit(0)), F.lit(n - 1)).cast("long")
