"""Integer geometry of half-open rectangles, Z-order numbers, and text forms of regions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def overlaps(ax: int, ay: int, bx: int, by: int, w: int, h: int) -> bool:
    return abs(ax - bx) < w and abs(ay - by) < h


def overlap_area(ax: int, ay: int, bx: int, by: int, w: int, h: int) -> int:
    return max(0, w - abs(ax - bx)) * max(0, h - abs(ay - by))


def interleave(i: int, j: int) -> int:
    """Z-order number of nonnegative i (even bits) and j (odd bits)."""
    out = bit = 0
    while i >> bit or j >> bit:
        out |= (i >> bit & 1) << 2 * bit | (j >> bit & 1) << 2 * bit + 1
        bit += 1
    return out


def _spread(v: Column) -> Column:
    """Bits of a number below 2**31 moved to even places; four shifts, each halving the runs of adjacent bits."""
    v = v.cast("long")
    for shift, mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
        v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask))
    return v


def z_order(i: Column, j: Column) -> Column:
    return _spread(i).bitwiseOR(F.shiftleft(_spread(j), 1))


def cell_of(value: Column, size: int) -> Column:
    return F.floor(value / F.lit(size)).cast("long") if size == 1 else ((value - F.pmod(value, F.lit(size))) / F.lit(size)).cast("long")


def wkt(x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    corner = lambda a, b: F.concat_ws(" ", a.cast("string"), b.cast("string"))
    return F.concat(F.lit("POLYGON(("), F.concat_ws(", ", corner(x0, y0), corner(x1, y0), corner(x1, y1), corner(x0, y1), corner(x0, y0)), F.lit("))"))
