"""Exact integer geometry as column expressions: no floating point decides a predicate.

On a grid of 2**14 a cross product stays below 2**29 and its square below 2**58, so LONG is enough; ANSI mode would
turn an overlooked overflow into an error.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

Line = tuple[Column, Column, Column, Column]
Box = tuple[Column, Column, Column, Column]


def line(prefix: str = "") -> Line:
    """The four coordinates by name: ``line('s_')`` is s_x1, s_y1, s_x2, s_y2."""
    return tuple(F.col(f"{prefix}{c}") for c in ("x1", "y1", "x2", "y2"))


def cross(ax, ay, bx, by, px, py) -> Column:
    return (bx - ax) * (py - ay) - (by - ay) * (px - ax)


def orient(ax, ay, bx, by, px, py) -> Column:
    return F.signum(cross(ax, ay, bx, by, px, py).cast("double")).cast("int")


def seg_bbox(s: Line) -> Box:
    return F.least(s[0], s[2]), F.least(s[1], s[3]), F.greatest(s[0], s[2]), F.greatest(s[1], s[3])


def dilate(box: Box, r: int) -> Box:
    return box[0] - r, box[1] - r, box[2] + r, box[3] + r


def boxes_touch(a: Box, b: Box) -> Column:
    """Closed boxes share a point."""
    return (a[0] <= b[2]) & (b[0] <= a[2]) & (a[1] <= b[3]) & (b[1] <= a[3])


def boxes_overlap_open(a: Box, b: Box) -> Column:
    return (a[0] < b[2]) & (b[0] < a[2]) & (a[1] < b[3]) & (b[1] < a[3])


def block_box(level, bx, by, bits: int = 14) -> Box:
    """The square of a block: lower corner inside, upper corner the next block's."""
    size = F.call_function("shiftleft", F.lit(1).cast("long"), (F.lit(bits) - level).cast("int"))
    return bx * size, by * size, (bx + 1) * size, (by + 1) * size


def line_in_box(s: Line, b: Box) -> Column:
    """The line meets the open square, or runs along its lower or left border.

    A line that only touches a border from outside is not in; a line on a border is in exactly one of its two sides.
    """
    xlo, ylo, xhi, yhi = seg_bbox(s)
    flat_x, flat_y = s[0] == s[2], s[1] == s[3]
    in_x = F.when(flat_x, (b[0] <= xlo) & (xlo < b[2])).otherwise((xlo < b[2]) & (xhi > b[0]))
    in_y = F.when(flat_y, (b[1] <= ylo) & (ylo < b[3])).otherwise((ylo < b[3]) & (yhi > b[1]))
    corners = [cross(*s, x, y) for x in (b[0], b[2]) for y in (b[1], b[3])]
    return in_x & in_y & (flat_x | flat_y | ((F.least(*corners) < 0) & (F.greatest(*corners) > 0)))


def segments_touch(s: Line, t: Line) -> Column:
    """The closed segments share a point."""
    a, b = orient(*s, t[0], t[1]) * orient(*s, t[2], t[3]), orient(*t, s[0], s[1]) * orient(*t, s[2], s[3])
    return boxes_touch(seg_bbox(s), seg_bbox(t)) & (a <= 0) & (b <= 0)


def point_near(px, py, s: Line, r: int) -> Column:
    """A point lies within ``r`` of a segment."""
    dx, dy = s[2] - s[0], s[3] - s[1]
    along, length2 = (px - s[0]) * dx + (py - s[1]) * dy, dx * dx + dy * dy
    to_a = (px - s[0]) * (px - s[0]) + (py - s[1]) * (py - s[1])
    to_b = (px - s[2]) * (px - s[2]) + (py - s[3]) * (py - s[3])
    c = cross(*s, px, py)
    r2 = F.lit(r * r).cast("long")
    return F.when(along <= 0, to_a <= r2).when(along >= length2, to_b <= r2).otherwise(c * c <= r2 * length2)


def within_distance(s: Line, t: Line, r: int) -> Column:
    """The segments come within ``r`` of each other; box test first."""
    close = boxes_touch(dilate(seg_bbox(s), r), seg_bbox(t))
    if not r:
        return close & segments_touch(s, t)
    ends = [point_near(t[0], t[1], s, r), point_near(t[2], t[3], s, r), point_near(s[0], s[1], t, r), point_near(s[2], s[3], t, r)]
    return close & (reduce(lambda a, b: a | b, ends) | segments_touch(s, t))


def point_dist2(px, py, s: Line) -> Column:
    """Squared distance of a point and a segment, as double."""
    dx, dy = s[2] - s[0], s[3] - s[1]
    along, length2 = (px - s[0]) * dx + (py - s[1]) * dy, dx * dx + dy * dy
    to_a = (px - s[0]) * (px - s[0]) + (py - s[1]) * (py - s[1])
    to_b = (px - s[2]) * (px - s[2]) + (py - s[3]) * (py - s[3])
    c = cross(*s, px, py).cast("double")
    return F.when(along <= 0, to_a.cast("double")).when(along >= length2, to_b.cast("double")).otherwise(c * c / length2.cast("double"))


def dist2(s: Line, t: Line) -> Column:
    """Squared distance of two segments, for ranking and reports."""
    return F.when(segments_touch(s, t), F.lit(0.0)).otherwise(
        F.least(point_dist2(t[0], t[1], s), point_dist2(t[2], t[3], s), point_dist2(s[0], s[1], t), point_dist2(s[2], s[3], t))
    )


def box_perimeter(b: Box) -> Column:
    return 2 * ((b[2] - b[0]) + (b[3] - b[1]))


def box_area(b: Box) -> Column:
    return (b[2] - b[0]) * (b[3] - b[1])


def box_overlap_area(a: Box, b: Box) -> Column:
    w, h = F.least(a[2], b[2]) - F.greatest(a[0], b[0]), F.least(a[3], b[3]) - F.greatest(a[1], b[1])
    return F.greatest(w, F.lit(0)) * F.greatest(h, F.lit(0))


def cut_at(s: Line, axis: str, c) -> tuple[Column, Column]:
    """Floor and ceiling of the other coordinate where the line's carrier crosses ``axis`` = c; the line must not be parallel to it."""
    u1, v1, u2, v2 = (s[0], s[1], s[2], s[3]) if axis == "x" else (s[1], s[0], s[3], s[2])
    d = F.when(u1 < u2, u2 - u1).otherwise(u1 - u2)
    n = F.when(u1 < u2, (c - u1) * (v2 - v1)).otherwise((u1 - c) * (v2 - v1))
    d = F.when(d == 0, F.lit(1)).otherwise(d).cast("long")
    low = F.round((n - F.pmod(n, d)).cast("double") / d).cast("long")  # an exact multiple below 2**29
    return v1 + low, v1 + low + F.when(F.pmod(n, d) == 0, 0).otherwise(1)


def clip_axis(box: Box, s: Line, axis: str, c) -> tuple[Box, Box, Column, Column]:
    """Boxes of the parts of a line piece on the low and the high side of ``axis`` = c, rounded outward, and whether each part exists.

    A piece that lies on the cut goes to the high side.
    """
    low, high = cut_at(s, axis, c)
    lo, hi, side_lo, side_hi = (box[0], box[2], box[1], box[3]) if axis == "x" else (box[1], box[3], box[0], box[2])
    spans = (lo < c) & (hi > c)
    rises = (s[2] - s[0]) * (s[3] - s[1]) >= 0
    low_lo = F.when(spans & ~rises, F.greatest(side_lo, low)).otherwise(side_lo)
    low_hi = F.when(spans & rises, F.least(side_hi, high)).otherwise(side_hi)
    high_lo = F.when(spans & rises, F.greatest(side_lo, low)).otherwise(side_lo)
    high_hi = F.when(spans & ~rises, F.least(side_hi, high)).otherwise(side_hi)
    at = F.lit(c) if isinstance(c, int) else c
    end, begin = F.when(spans, at).otherwise(hi), F.when(spans, at).otherwise(lo)
    if axis == "x":
        a, b = (lo, low_lo, end, low_hi), (begin, high_lo, hi, high_hi)
    else:
        a, b = (low_lo, lo, low_hi, end), (high_lo, begin, high_hi, hi)
    return a, b, lo < c, (hi > c) | (lo >= c)
