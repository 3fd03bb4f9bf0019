"""Morton codes of quadrants: prefix code z at depth lev, x on the even bits."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from quadindex.sources.model import DEPTH

#: Fixed masks of the bit-spreading steps, widest shift first.
_SPREAD = ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555))


def _long(v) -> Column:
    return F.lit(v).cast("long")


def _spread(x: Column) -> Column:
    x = x.cast("long")
    for shift, mask in _SPREAD:
        x = x.bitwiseOR(F.shiftleft(x, shift)).bitwiseAND(_long(mask))
    return x


def _gather(z: Column) -> Column:
    x = z.bitwiseAND(_long(_SPREAD[-1][1]))
    for (shift, _), (_, mask) in zip(_SPREAD[::-1], [*_SPREAD[-2::-1], (0, 0x00000000FFFFFFFF)], strict=True):
        x = x.bitwiseOR(F.shiftright(x, shift)).bitwiseAND(_long(mask))
    return x


def morton_encode(x: Column, y: Column) -> Column:
    return _spread(x).bitwiseOR(F.shiftleft(_spread(y), 1))


def morton_decode(z: Column) -> tuple[Column, Column]:
    return _gather(z), _gather(F.shiftright(z, 1))


def quadrant_box(z: Column, lev: Column, h: int = DEPTH) -> tuple[Column, Column, Column, Column]:
    """xmin, ymin, xmax, ymax of the closed square in lattice units."""
    qx, qy = morton_decode(z)
    w = shift_left(_long(1), F.lit(h + 1) - lev)
    return qx * w, qy * w, (qx + 1) * w, (qy + 1) * w


def shift_left(a: Column, n: Column) -> Column:
    return F.call_function("shiftleft", a, n.cast("int"))


def shift_right(a: Column, n: Column) -> Column:
    return F.call_function("shiftright", a, n.cast("int"))


def ancestor(z: Column, levels_up: Column) -> Column:
    return shift_right(z, levels_up * 2)


def common_depth(z1: Column, z2: Column, h: int = DEPTH) -> Column:
    """Depth of the smallest quadrant holding both finest cells: half of the leading zeros of the codes' exclusive or."""
    x = z1.bitwiseXOR(z2)
    return F.when(x == 0, F.lit(h)).otherwise(F.lit(h) - F.ceil(F.length(F.bin(x)) / 2)).cast("int")


def min_enclosing_quadrant(xmin: Column, ymin: Column, xmax: Column, ymax: Column, max_depth: int, h: int = DEPTH) -> tuple[Column, Column]:
    """(z, lev) of the deepest quadrant around a bounding box, not deeper than max_depth."""
    z1, z2 = (morton_encode(F.floor(x / 2), F.floor(y / 2)) for x, y in ((xmin, ymin), (xmax, ymax)))
    lev = F.least(common_depth(z1, z2, h), F.lit(max_depth))
    return shift_right(z1, (F.lit(h) - lev) * 2), lev


def codes_overlap(z1: Column, l1: Column, z2: Column, l2: Column) -> Column:
    """One quadrant contains the other or they are equal: the deeper code, cut to the other's depth, is the other."""
    low = F.least(l1, l2)
    return ancestor(z1, l1 - low) == ancestor(z2, l2 - low)


def padded_range(z: Column, lev: Column, h: int = DEPTH) -> tuple[Column, Column]:
    up = (F.lit(h) - lev) * 2
    lo = shift_left(z, up)
    return lo, lo + shift_left(_long(1), up) - 1


def quadkey(z: Column, lev: Column) -> Column:
    """The code as text: one base-4 digit a level, the root is empty."""
    return F.when(lev == 0, F.lit("")).otherwise(F.lpad(F.conv(z.cast("string"), 10, 4), 32, "0").substr(F.lit(33) - lev, lev.cast("int")))
