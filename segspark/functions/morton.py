"""Addresses of quadtree blocks: arithmetic only, no pointers."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import MAX_LEVEL


def _spread(v: Column) -> Column:
    """The low 16 bits of ``v``, with a zero between each two."""
    v = v.cast("long")
    for shift, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
        v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask).cast("long"))
    return v


def morton(bx: Column, by: Column) -> Column:
    """Bits of x and y interleaved, x lowest; blocks of one level in this order lie along a Z curve."""
    return _spread(bx).bitwiseOR(F.shiftleft(_spread(by), 1))


def shift_by(v: Column, n: Column) -> Column:
    return F.call_function("shiftright", v, n.cast("int"))


def ancestor(v: Column, level: Column, at: Column) -> Column:
    """Block coordinate at level ``at`` of the block with coordinate ``v`` at ``level``."""
    return shift_by(v, level - at)


def block_of(v: Column, level: Column) -> Column:
    """Block coordinate at ``level`` of a grid coordinate."""
    return shift_by(v, F.lit(MAX_LEVEL) - level)


def block_range(code: Column, level: Column) -> tuple[Column, Column]:
    """First and last code at the deepest level below a block."""
    up = (2 * (F.lit(MAX_LEVEL) - level)).cast("int")
    first = F.call_function("shiftleft", code, up)
    return first, first + F.call_function("shiftleft", F.lit(1).cast("long"), up) - 1


def common_level(lo_x, hi_x, lo_y, hi_y) -> Column:
    """The deepest level at which two corners lie in one block."""
    apart = lo_x.bitwiseXOR(hi_x).bitwiseOR(lo_y.bitwiseXOR(hi_y))
    return F.when(apart == 0, F.lit(MAX_LEVEL)).otherwise(F.lit(MAX_LEVEL) - F.length(F.bin(apart))).cast("int")


def quadkey(level: Column, code: Column) -> Column:
    """The block's address as text, one digit 0 to 3 per level."""
    return F.when(level == 0, F.lit("")).otherwise(F.lpad(F.conv(code.cast("string"), 10, 4), level, "0"))
