"""Splits of nodes that fit in one task, by array operations; the same splits as the distributed rounds, without a round for each.

Distributed rounds split nodes while they are larger than ``LOCAL_ROWS``; the rest of each node's tree is made here. Node ids are
paths in a binary tree of splits.
"""

from __future__ import annotations

import math

import numpy as np

from ..model import GRID

LOCAL_ROWS = 200_000
NONE = 1 << 40


def running(box: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Boxes of the first i rows and of the rows from i on, i from 0 to all; an empty box is inside out."""
    n = len(box)
    first, rest = np.empty((n + 1, 4), np.int64), np.empty((n + 1, 4), np.int64)
    first[0] = rest[n] = (NONE, NONE, -NONE, -NONE)
    for k in range(4):
        f = np.minimum if k < 2 else np.maximum
        first[1:, k] = f.accumulate(box[:, k])
        rest[:n, k] = f.accumulate(box[::-1, k])[::-1]
    return first, rest


def perimeter(b: np.ndarray) -> np.ndarray:
    return np.where(b[:, 0] > b[:, 2], 0, 2 * ((b[:, 2] - b[:, 0]) + (b[:, 3] - b[:, 1])))


def area(b: np.ndarray) -> np.ndarray:
    return np.where(b[:, 0] > b[:, 2], 0, (b[:, 2] - b[:, 0]) * (b[:, 3] - b[:, 1]))


def overlap(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    w, h = np.minimum(a[:, 2], b[:, 2]) - np.maximum(a[:, 0], b[:, 0]), np.minimum(a[:, 3], b[:, 3]) - np.maximum(a[:, 1], b[:, 1])
    return np.maximum(w, 0) * np.maximum(h, 0)


def rtree_split(cols: list[np.ndarray], orders: list[np.ndarray], min_fill: float, metric: str) -> np.ndarray:
    """The rows of the high side of the cheapest legal split; ``orders``: the rows of a node by low edge, then id, on each axis."""
    n, best = len(orders[0]), None
    need = min(n // 2, max(1, math.ceil(n * min_fill)))
    last = min(n - need, n - 1)
    for axis, order in enumerate(orders):
        a, b = [], []
        for k, col in enumerate(cols):
            f, c = (np.minimum if k < 2 else np.maximum), col[order]
            a.append(f.accumulate(c[:last])[need - 1 :])
            b.append(f.accumulate(c[need:][::-1])[::-1][: last - need + 1])
        sides = [(x[2] - x[0], x[3] - x[1]) for x in (a, b)]
        per, size = (2 * sum(w + h for w, h in sides), lambda: sum(w * h for w, h in sides)) if metric != "area" else (sum(w * h for w, h in sides), lambda: 2 * sum(w + h for w, h in sides))
        one, two = (per, size) if metric != "overlap" else (np.maximum(np.minimum(a[2], b[2]) - np.maximum(a[0], b[0]), 0) * np.maximum(np.minimum(a[3], b[3]) - np.maximum(a[1], b[1]), 0), lambda: per)
        ties = np.nonzero(one == one.min())[0]
        second = two()[ties]
        k = int(ties[second.argmin()])
        price = (int(one[k]), int(second.min()))
        if best is None or price < best[0]:
            best = price, order[need + k :]
    return best[1]


def rtree_paths(ids: np.ndarray, box: np.ndarray, node: int, M: int, min_fill: float, metric: str, log: list | None = None) -> np.ndarray:
    """The path of the group of at most ``M`` that each row of one node ends in. ``log`` gets (depth, size, candidates, priced, clipped) of each split."""
    cols = [np.ascontiguousarray(box[:, k]) for k in range(4)]
    # Sorted once: the parts of a sorted list stay sorted.
    path, work, side = np.full(len(ids), node, np.int64), [[np.lexsort((ids, cols[k])) for k in (0, 1)]], np.zeros(len(ids), bool)
    while work:
        orders = work.pop()
        rows = orders[0]
        if len(rows) <= M:
            continue
        if log is not None:
            need = min(len(rows) // 2, max(1, math.ceil(len(rows) * min_fill)))
            tried = 2 * max(0, min(len(rows) - need, len(rows) - 1) - need + 1)
            log.append((int(path[rows[0]]).bit_length() - 1, len(rows), tried, tried, 0))
        side[rtree_split(cols, orders, min_fill, metric)] = True
        hits = [side[o] for o in orders]
        path[rows] = 2 * path[rows] + hits[0]
        side[rows] = False
        work += [[o[~h] for o, h in zip(orders, hits)], [o[h] for o, h in zip(orders, hits)]]
    return path


def cut_pieces(seg: np.ndarray, box: np.ndarray, axis: int, c: int) -> tuple[np.ndarray, np.ndarray]:
    """Boxes of both parts of pieces that straddle ``c``, rounded outward."""
    u1, v1, u2, v2 = (seg[:, k] for k in ((0, 1, 2, 3) if axis == 0 else (1, 0, 3, 2)))
    run = np.where(u1 < u2, (c - u1) * (v2 - v1), (u1 - c) * (v2 - v1))
    length = np.maximum(1, np.abs(u2 - u1))
    low = v1 + run // length
    high = low + (run % length != 0)
    rises = (seg[:, 2] - seg[:, 0]) * (seg[:, 3] - seg[:, 1]) >= 0
    side = 1 - axis
    a, b = box.copy(), box.copy()
    a[:, axis + 2] = b[:, axis] = c
    a[:, side] = np.where(rises, box[:, side], np.maximum(box[:, side], low))
    a[:, side + 2] = np.where(rises, np.minimum(box[:, side + 2], high), box[:, side + 2])
    b[:, side] = np.where(rises, np.maximum(box[:, side], low), box[:, side])
    b[:, side + 2] = np.where(rises, box[:, side + 2], np.minimum(box[:, side + 2], high))
    return a, b


def part(seg: np.ndarray, box: np.ndarray, axis: int, c: int):
    """(rows, boxes) of both sides of a cut; straddling pieces are on both."""
    lo, hi = box[:, axis], box[:, axis + 2]
    both = np.nonzero((lo < c) & (hi > c))[0]
    low, high = np.nonzero((lo < c) & (hi <= c))[0], np.nonzero(lo >= c)[0]
    a, b = cut_pieces(seg[both], box[both], axis, c)
    return (np.concatenate((low, both)), np.concatenate((box[low], a))), (np.concatenate((high, both)), np.concatenate((box[high], b)))


def candidate_cuts(box: np.ndarray, axis: int, fill: float, search: str, c: int) -> np.ndarray:
    """The low edges that leave enough pieces, and not all, on both sides."""
    n, lo = len(box), np.sort(box[:, axis])
    cuts = np.unique(lo)
    if search == "quantile":
        cuts = np.unique(lo[[max(0, math.ceil(n * i / (c + 1)) - 1) for i in range(1, c + 1)]])
    ends = np.sort(2 * box[:, axis + 2] + (box[:, axis] == box[:, axis + 2]))
    n_low = np.searchsorted(lo, cuts, "left")
    n_high = n - np.searchsorted(ends, 2 * cuts, "right")
    need = max(1, math.ceil(n * fill))
    return cuts[(n_low >= need) & (n_high >= need) & (n_low < n) & (n_high < n)]


#: Pairs of a piece and a cut that are evaluated at once, and how many cuts the blocks of ``straddled`` have.
PAIRS, BLOCK_CUTS = 1 << 19, (512, 64, 8)
#: Ends of no box: those of the low part, then of the high part.
NO_ENDS = (NONE, NONE, -NONE, -NONE) * 2


def spread(first: np.ndarray, last: np.ndarray, pairs: int | None = None):
    """(row, i) for each i in ``first`` to ``last`` - 1 of a row, in portions of about ``pairs``, by default ``PAIRS``."""
    n = np.maximum(last - first, 0)
    rows = np.nonzero(n)[0]
    ends = np.cumsum(n[rows])
    at = 0
    while at < len(rows):
        upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + (pairs or PAIRS), "right")))
        own, k = rows[at:upto], n[rows[at:upto]]
        yield np.repeat(own, k), np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k) + np.repeat(first[own], k)
        at = upto


def straddled(seg: np.ndarray, box: np.ndarray, axis: int, cuts: np.ndarray, widths: tuple[int, ...] = BLOCK_CUTS) -> tuple[np.ndarray, np.ndarray]:
    """Of each of the sorted ``cuts``: the ends of the boxes of the parts of all pieces that straddle it, low side then high side, and how many do.

    Every end of a part rises or falls with the cut. So in a block of cuts that a piece straddles, it stays between its values at the first and the last
    of them, and only pieces that go beyond what is reached at every cut of the block are looked at again in narrower blocks, and at last cut by cut.
    """
    m = len(cuts)
    first, last = np.searchsorted(cuts, box[:, axis], "right"), np.searchsorted(cuts, box[:, axis + 2], "left")
    last = np.maximum(first, last)
    clips = np.cumsum(np.bincount(first, minlength=m + 1) - np.bincount(last, minlength=m + 1))[:m]
    ends = np.tile(np.array(NO_ENDS, np.int64), (m, 1))
    rows = np.nonzero(last > first)[0]
    first, last = first[rows], last[rows]
    sides = [k for k in range(8) if k not in (axis + 2, axis + 4)]  # the other two ends are the cut itself
    for width in widths if int((last - first).sum()) > PAIRS else ():
        blocks = m // width
        b0, b1 = -(-first // width), last // width
        whole = np.nonzero(b1 > b0)[0]
        if not len(whole):
            continue
        sure, held = np.tile(np.array(NO_ENDS, np.int64), (blocks, 1)), ends[: blocks * width].reshape(blocks, width, 8)
        for k in sides:
            sure[:, k] = held[:, :, k].max(axis=1) if k % 4 < 2 else held[:, :, k].min(axis=1)
        kept = []
        for row, i in spread(b0[whole], b1[whole]):
            row = rows[whole[row]]
            x, y = (np.hstack(cut_pieces(seg[row], box[row], axis, cuts[at])) for at in (i * width, (i + 1) * width - 1))
            least, most = np.minimum(x, y), np.maximum(x, y)
            for k in sides:
                (np.minimum if k % 4 < 2 else np.maximum).at(sure[:, k], i, most[:, k] if k % 4 < 2 else least[:, k])
            beyond = np.zeros(len(row), bool)
            for k in sides:
                beyond |= least[:, k] < sure[i, k] if k % 4 < 2 else most[:, k] > sure[i, k]
            kept.append((row[beyond], i[beyond], least[beyond], most[beyond]))
        for k in sides:
            f = np.minimum if k % 4 < 2 else np.maximum
            held[:, :, k] = f(held[:, :, k], sure[:, None, k])
        again = []
        for row, i, least, most in kept:
            beyond = np.zeros(len(row), bool)
            for k in sides:
                beyond |= least[:, k] < sure[i, k] if k % 4 < 2 else most[:, k] > sure[i, k]
            again.append((row[beyond], i[beyond] * width, (i[beyond] + 1) * width))
        inside = b1 > b0
        parts = [(rows, first, np.where(inside, b0 * width, last)), (rows[inside], b1[inside] * width, last[inside]), *again]
        rows, first, last = (np.concatenate(x) for x in zip(*parts))
        some = last > first
        rows, first, last = rows[some], first[some], last[some]
    for row, i in spread(first, last):
        found = np.hstack(cut_pieces(seg[rows[row]], box[rows[row]], axis, cuts[i]))
        for k in sides:
            (np.minimum if k % 4 < 2 else np.maximum).at(ends[:, k], i, found[:, k])
    ends[clips > 0, axis + 2] = ends[clips > 0, axis + 4] = cuts[clips > 0]
    return ends, clips


def rplus_cut(seg: np.ndarray, box: np.ndarray, fill: float, search: str, c: int, tried: list | None = None) -> tuple[int, int] | None:
    """The cheapest legal cut (axis, coordinate); prices are bounded by whole pieces first, and clipped only where a cut can still win."""
    known = []
    for axis in (0, 1):
        cuts = candidate_cuts(box, axis, fill, search, c)
        if not len(cuts):
            continue
        lo, key = box[:, axis], 2 * box[:, axis + 2] + (box[:, axis] == box[:, axis + 2])
        by_end, by_begin = np.argsort(key, kind="stable"), np.argsort(lo, kind="stable")
        ended, not_ended = running(box[by_end])
        begun, not_begun = running(box[by_begin])
        e, s = np.searchsorted(key[by_end], 2 * cuts, "right"), np.searchsorted(lo[by_begin], cuts, "left")
        least = perimeter(ended[e]) + perimeter(not_begun[s])
        most = perimeter(begun[s]) + perimeter(not_ended[e])
        known.append((axis, cuts, ended[e], not_begun[s], least, most))
    if not known:
        return None
    bound = min(k[5].min() for k in known)
    best = None
    for axis, cuts, low, high, least, _ in known:
        chosen = np.nonzero(least <= bound)[0] if search == "bounded" else np.arange(len(cuts))
        if tried is not None:
            tried.append((len(cuts), len(chosen)))
        if not len(chosen):
            continue
        ends, _ = straddled(seg, box, axis, cuts[chosen])
        both = lambda whole, own: np.hstack((np.minimum(whole[:, :2], own[:, :2]), np.maximum(whole[:, 2:], own[:, 2:])))
        a, b = both(low[chosen], ends[:, :4]), both(high[chosen], ends[:, 4:])
        first, second = perimeter(a) + perimeter(b), area(a) + area(b)
        i = np.lexsort((second, first))[0]  # equal prices stay in the order of the cuts
        price = (int(first[i]), int(second[i]), axis, int(cuts[chosen[i]]))
        best = price if best is None or price < best else best
    return best[2], best[3]


def rplus_leaves(seg: np.ndarray, box: np.ndarray, region: tuple, M: int, min_fill: float, fill: float, search: str, c: int, log: list | None = None):
    """(rows, boxes, region) of the leaves that one node ends in; a leaf that no cut can split at any fill stays over-full. ``log`` as in ``rtree_paths``."""
    work = [(np.arange(len(seg)), box, 0, region, fill)]
    while work:
        rows, own, depth, reg, least = work.pop()
        if len(rows) <= M:
            yield rows, own, reg
            continue
        tried: list[tuple[int, int]] = []
        cut = rplus_cut(seg[rows], own, least, search, c, tried)
        if log is not None:
            clipped = 0 if cut is None else int(((own[:, cut[0]] < cut[1]) & (own[:, cut[0] + 2] > cut[1])).sum())
            log.append((depth, len(rows), sum(x for x, _ in tried), sum(x for _, x in tried), clipped))
        if cut is None and least == 0:
            yield rows, own, reg
        elif cut is None:
            work.append((rows, own, depth, reg, least / 2 if least >= min_fill / 2 else 0.0))
        else:
            axis, at = cut
            low, high = part(seg[rows], own, axis, at)
            a, b = list(reg), list(reg)
            a[axis + 2] = b[axis] = at
            work += [(rows[low[0]], low[1], depth + 1, tuple(a), min_fill), (rows[high[0]], high[1], depth + 1, tuple(b), min_fill)]


def in_blocks(seg: np.ndarray, level: int, bx: np.ndarray, by: np.ndarray) -> np.ndarray:
    """Which lines are in their block, by the rule of ``geom.line_in_box``."""
    size = GRID >> level
    xlo, ylo, xhi, yhi = bx * size, by * size, (bx + 1) * size, (by + 1) * size
    ax, ay, cx, cy = seg.T
    left, right, low, high = np.minimum(ax, cx), np.maximum(ax, cx), np.minimum(ay, cy), np.maximum(ay, cy)
    flat_x, flat_y = ax == cx, ay == cy
    in_x = (left < xhi) & np.where(flat_x, left >= xlo, right > xlo)
    in_y = (low < yhi) & np.where(flat_y, low >= ylo, high > ylo)
    sides = np.stack([(cx - ax) * (y - ay) - (cy - ay) * (x - ax) for x in (xlo, xhi) for y in (ylo, yhi)])
    return in_x & in_y & (flat_x | flat_y | ((sides.min(axis=0) < 0) & (sides.max(axis=0) > 0)))


#: Cells of the deepest level, for each line of a block, up to which its levels are counted as grids; spans that are evaluated at once.
LINE_CELLS, SPANS = 64, 1 << 16


def column_spans(seg: np.ndarray, size: int, first: tuple[int, int], side: int):
    """(row, column, low, high) of each column that a line meets of the square of ``side`` times ``side`` blocks of ``size`` from block ``first`` on: its blocks there,
    both ends counted in, by the rule of ``in_blocks``. In portions. A line rises or falls, so inside a column it meets the blocks between its values at both ends."""
    turn = seg[:, 0] > seg[:, 2]
    x1, y1, x2, y2 = (np.where(turn, seg[:, (k + 2) % 4], seg[:, k]) for k in range(4))
    upright = x1 == x2
    run, rise = np.where(upright, 1, x2 - x1), y2 - y1
    start = x1 // size
    end = np.where(upright, start, -(-x2 // size) - 1)
    level, tall = y1 * run, run * size
    for row, column in spread(np.maximum(start, first[0]), np.minimum(end, first[0] + side - 1) + 1, SPANS):
        x, up, base = x1[row], rise[row], level[row]
        a = base + (np.maximum(column * size, x) - x) * up
        b = base + np.where(upright[row], 1, np.minimum((column + 1) * size, x2[row]) - x) * up
        low, high, per = np.minimum(a, b), np.maximum(a, b), tall[row]
        i = low // per
        j = np.where(up == 0, i, -(-high // per) - 1)
        i, j = np.maximum(i, first[1]), np.minimum(j, first[1] + side - 1)
        some = i <= j
        yield row[some], column[some], i[some], j[some]


def grid_counts(seg: np.ndarray, level: int, bx: int, by: int, steps: int) -> np.ndarray:
    """How many lines are in each block ``steps`` levels below a block, by x and y. A line is counted by its runs of blocks along its longer side, two ends of a run each."""
    side, size, first = 1 << steps, GRID >> (level + steps), (bx << steps, by << steps)
    flat = np.abs(seg[:, 2] - seg[:, 0]) > np.abs(seg[:, 3] - seg[:, 1])
    out = np.zeros((side, side), np.int64)
    for own, at, grid in ((seg[~flat], first, out), (seg[flat][:, [1, 0, 3, 2]], first[::-1], out.T)):
        ends = np.zeros(side * (side + 1), np.int64)
        for _, column, i, j in column_spans(own, size, at, side):
            place = (column - at[0]) * (side + 1) - at[1]
            ends += np.bincount(place + i, minlength=len(ends))
            ends -= np.bincount(place + j + 1, minlength=len(ends))
        grid += ends.reshape(side, side + 1).cumsum(axis=1)[:, :-1]
    return out


def grid_leaves(seg: np.ndarray, level: int, bx: int, by: int, b: int, max_level: int) -> np.ndarray:
    """(level, bx, by, lines) of the leaves that hold lines below a block of more than ``b`` lines, a grid of counts a level."""
    live, out = np.ones((1, 1), bool), []
    for steps in range(1, max_level - level + 1):
        n = grid_counts(seg, level, bx, by, steps)
        live = live.repeat(2, axis=0).repeat(2, axis=1)
        over = live & (n > b) & (level + steps < max_level)
        i, j = np.nonzero(live & ~over & (n > 0))
        out.append(np.column_stack((np.full(len(i), level + steps), (bx << steps) + i, (by << steps) + j, n[i, j])))
        live = over
        if not over.any():
            break
    return np.concatenate(out)


def quad_leaves(seg: np.ndarray, level: int, bx: int, by: int, b: int, max_level: int, limit: int) -> list[tuple]:
    """(rows, level, bx, by, lines in that block) of the leaves below one block, all blocks of a level at once. Above ``limit`` rows it stops after
    the level it is at, and blocks over ``b`` are left to be split further."""
    rows, x, y, out, held, first = np.arange(len(seg)), np.full(len(seg), bx, np.int64), np.full(len(seg), by, np.int64), [], 0, True
    while True:
        _, at, n = np.unique(x << 32 | y, return_inverse=True, return_counts=True)
        n = n[at]
        over = (n > b) & (level < max_level)
        if not over.any() or (held + len(rows) > limit and not first):
            return [*out, (rows, level, x, y, n)]
        out.append((rows[~over], level, x[~over], y[~over], n[~over]))
        held += len(rows) - int(over.sum())
        rows, x, y = rows[over], x[over], y[over]
        level, first = level + 1, False
        kids = []
        for i, j in ((0, 0), (0, 1), (1, 0), (1, 1)):
            kx, ky = 2 * x + i, 2 * y + j
            hit = in_blocks(seg[rows], level, kx, ky)
            kids.append((rows[hit], kx[hit], ky[hit]))
        rows, x, y = (np.concatenate(k) for k in zip(*kids))


def quad_counts(seg: np.ndarray, level: int, bx: int, by: int, b: int, max_level: int, limit: int) -> np.ndarray:
    """(level, bx, by, lines) of the leaves below one block. Only counts are kept: crowded blocks are counted by grids, of others parts of more than ``limit`` rows are split one after the other."""
    work, out = [(np.arange(len(seg)), level, bx, by)], []
    while work:
        own, lv, x, y = work.pop()
        if len(own) > b and lv < max_level and 4 ** (max_level - lv) <= LINE_CELLS * len(own):
            out.append(grid_leaves(seg[own], lv, x, y, b, max_level))
            continue
        for rows, at, px, py, n in quad_leaves(seg[own], lv, x, y, b, max_level, limit):
            if not len(rows):
                continue
            order = np.lexsort((py, px))
            px, py, n = px[order], py[order], n[order]
            first = np.concatenate(([0], np.nonzero((np.diff(px) != 0) | (np.diff(py) != 0))[0] + 1))
            full = (n[first] > b) & (at < max_level)
            done = first[~full]
            out.append(np.column_stack((np.full(len(done), at), px[done], py[done], n[done])))
            if full.any():
                last = np.concatenate((first[1:], [len(px)]))
                work += [(own[rows[order[i:j]]], at, int(px[i]), int(py[i])) for i, j in zip(first[full].tolist(), last[full].tolist())]
    return np.concatenate(out) if out else np.empty((0, 4), np.int64)


def _across(first: np.ndarray, last: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, x, y): each row once for every block of its range."""
    tall = high - low + 1
    n = (last - first + 1) * tall
    row = np.repeat(np.arange(len(n)), n)
    k = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
    return row, first[row] + k // tall[row], low[row] + k % tall[row]


def _points_near(px, py, s: list[np.ndarray], r: int) -> np.ndarray:
    dx, dy = s[2] - s[0], s[3] - s[1]
    ux, uy, vx, vy = px - s[0], py - s[1], px - s[2], py - s[3]
    along, length2, c = ux * dx + uy * dy, dx * dx + dy * dy, dx * uy - dy * ux
    return np.where(along <= 0, ux * ux + uy * uy <= r * r, np.where(along >= length2, vx * vx + vy * vy <= r * r, c * c <= r * r * length2))


def lines_near(s: list[np.ndarray], t: list[np.ndarray], r: int) -> np.ndarray:
    """Which pairs of lines whose dilated boxes touch come within ``r`` of each other, by the rule of ``geom.within_distance``."""
    side = lambda a, px, py: np.sign((a[2] - a[0]) * (py - a[1]) - (a[3] - a[1]) * (px - a[0]))
    boxes = np.ones(len(s[0]), bool)
    for k in (0, 1):
        boxes &= (np.minimum(s[k], s[k + 2]) <= np.maximum(t[k], t[k + 2])) & (np.minimum(t[k], t[k + 2]) <= np.maximum(s[k], s[k + 2]))
    near = boxes & (side(s, t[0], t[1]) * side(s, t[2], t[3]) <= 0) & (side(t, s[0], s[1]) * side(t, s[2], s[3]) <= 0)
    if r:
        rest = np.nonzero(~near)[0]
        a, b = [x[rest] for x in s], [x[rest] for x in t]
        near[rest] = _points_near(b[0], b[1], a, r) | _points_near(b[2], b[3], a, r) | _points_near(a[0], a[1], b, r) | _points_near(a[2], a[3], b, r)
    return near


class AlignedLines:
    """Source lines under the blocks of one level that their boxes, dilated by ``r``, reach; ``meet`` finds the pairs with target lines."""

    CHUNK = 1 << 20

    def __init__(self, seg: np.ndarray, r: int, level: int):
        self.seg, self.r, self.shift, self.level = [np.ascontiguousarray(c) for c in seg.T], r, math.frexp(GRID)[1] - 1 - level, level
        self.box = self._box(self.seg, r)
        row, x, y = _across(*self._reach(self.box))
        block = x << level | y
        order = np.argsort(block, kind="stable")
        self.rows = row[order]
        self.starts = np.searchsorted(block[order], np.arange((1 << 2 * level) + 1))

    @staticmethod
    def _box(c: list[np.ndarray], r: int) -> list[np.ndarray]:
        return [np.minimum(c[0], c[2]) - r, np.maximum(c[0], c[2]) + r, np.minimum(c[1], c[3]) - r, np.maximum(c[1], c[3]) + r]

    def _reach(self, box: list[np.ndarray]) -> list[np.ndarray]:
        return [np.clip(v, 0, GRID - 1) >> self.shift for v in box]

    def meet(self, seg: np.ndarray, boxes: bool = False):
        """(source rows, target rows) of pairs within the distance, each in the one block that holds the lower left corner of what both boxes share. ``boxes``: the boxes of the lines are what is met."""
        seg = [np.ascontiguousarray(c) for c in seg.T]
        box = self._box(seg, 0)
        row, x, y = _across(*self._reach(box))
        block = x << self.level | y
        first = self.starts[block]
        n = self.starts[block + 1] - first
        ends = np.cumsum(n)
        at = 0
        while at < len(n):
            upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + self.CHUNK, "right")))
            own = n[at:upto]
            k = np.repeat(np.arange(at, upto), own)
            s = self.rows[np.arange(len(k)) - np.repeat(np.cumsum(own) - own, own) + first[k]]
            for lo in (0, 2):
                t = row[k]
                low = np.maximum(self.box[lo][s], box[lo][t])
                hit = (low <= np.minimum(self.box[lo + 1][s], box[lo + 1][t])) & (np.clip(low, 0, GRID - 1) >> self.shift == (y if lo else x)[k])
                s, k = s[hit], k[hit]
            t = row[k]
            hit = slice(None) if boxes else lines_near([c[s] for c in self.seg], [c[t] for c in seg], self.r)
            yield s[hit], t[hit]
            at = upto


def upward_cut(regions: np.ndarray, min_fill: float) -> tuple[int, int] | None:
    """The best cut of a node among its children's low edges: the shorter new side, then fewest children straddled, then the most even."""
    n, best = len(regions), None
    width = regions[:, 2:].max(axis=0) - regions[:, :2].min(axis=0)
    for axis in (0, 1):
        lo, hi = np.sort(regions[:, axis]), np.sort(regions[:, axis + 2])
        cuts = lo[np.concatenate(([True], lo[1:] != lo[:-1]))]
        low, high = np.searchsorted(lo, cuts, "left"), n - np.searchsorted(hi, cuts, "right")
        legal = (low > 0) & (low < n) & (high > 0) & (high < n)
        if not legal.any():
            continue
        cuts, low, high = cuts[legal], low[legal], high[legal]
        thin = np.minimum(low, high) < max(1, math.ceil(n * min_fill))
        i = np.lexsort((cuts, np.abs(low - high), low + high, thin))[0]
        key = (int(thin[i]), int(width[1 - axis]), int(low[i] + high[i]) - n, abs(int(low[i] - high[i])), axis, int(cuts[i]))
        best = key if best is None or key < best else best
    return None if best is None else (best[4], best[5])


def grow_regions(region: np.ndarray, M: int, min_fill: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[list[int]]]:
    """``grow`` by the regions of the leaves alone: their ids on all levels, a column a level, their regions, which leaf each is a part of, and the cuts (axis, place, side; one
    list) that made it so, in order."""
    n = len(region)
    ids, own, made, free, height = np.arange(1, n + 1)[:, None], np.arange(n), [], [n + 1], 0
    while (ids[:, height] != ids[0, height]).any():
        work, done, free = [(1, ids, region, own)], [], [*free, 2]
        while work:
            up, ids, region, own = work.pop()
            cut, spans = None, {}
            if len(ids) > M:
                spans[height] = _spans(ids[:, height], region)
                if len(spans[height][1]) > M:
                    cut = upward_cut(spans[height][1], min_fill)
            if cut is None:
                done.append((np.column_stack((ids, np.full(len(ids), up))), region, own))
                continue
            axis, at = cut
            high, low = region[:, axis] >= at, region[:, axis + 2] <= at
            halves = [np.nonzero(~high)[0], np.nonzero(~low)[0]]
            across = ~(high | low)
            sides = [[ids[rows], region[rows], own[rows]] for rows in halves]
            if across.any():
                for side, rows in enumerate(halves):
                    hit = np.nonzero(across[rows])[0]
                    sides[side][1][hit, axis if side else axis + 2] = at
                    # A part is named by the cut that made it: what it was before, and the cut.
                    was = sides[side][2][hit].tolist()
                    sides[side][2][hit] = np.arange(n + len(made), n + len(made) + len(hit))
                    made += [(x, axis, at, side) for x in was]
            for k in range(height + 1):
                at_, span = spans[k] if k in spans else _spans(ids[:, k], region)
                split = (span[:, axis] < at) & (span[:, axis + 2] > at)
                if split.any():
                    new = free[k] + 2 * (np.cumsum(split) - 1)
                    free[k] += 2 * int(split.sum())
                    for side, rows in enumerate(halves):
                        which = at_[rows]
                        sides[side][0][:, k] = np.where(split[which], new[which] + side, sides[side][0][:, k])
            work += [(free[-1] + side, *sides[side]) for side in (0, 1)]
            free[-1] += 2
        ids, region, own = (np.concatenate(x) for x in zip(*done))
        height += 1
    cuts: list[list[int]] = []
    first = own.copy()
    for i, x in enumerate(own.tolist()):
        steps = []
        while x >= n:
            x, *step = made[x - n]
            steps.append(step)
        first[i] = x
        cuts.append([v for step in reversed(steps) for v in step])
    return ids, region, first, cuts


def _spans(ids: np.ndarray, region: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which node each region is of, and the rectangles of the nodes."""
    order = np.argsort(ids, kind="stable")
    held = ids[order]
    new = np.concatenate(([True], held[1:] != held[:-1]))
    starts = np.nonzero(new)[0]
    at = np.empty(len(ids), np.int64)
    at[order] = np.cumsum(new) - 1
    own = region[order]
    return at, np.hstack((np.minimum.reduceat(own[:, :2], starts), np.maximum.reduceat(own[:, 2:], starts)))


def cut_along(seg: np.ndarray, box: np.ndarray, cuts: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
    """Of each piece the box that is left on the sides of its list of cuts (axis, place, side), one after the other; and whether anything is."""
    box, left = box.copy(), np.ones(len(box), bool)
    for k in range(0, max(map(len, cuts), default=0), 3):
        for axis in (0, 1):
            rows = np.array([i for i, c in enumerate(cuts) if len(c) > k and c[k] == axis], np.int64)
            at, high = (np.array([cuts[i][k + j] for i in rows], np.int64) for j in (1, 2))
            lo, hi = box[rows, axis], box[rows, axis + 2]
            both = (lo < at) & (hi > at)
            left[rows] &= np.where(high == 1, both | (lo >= at), lo < at)
            rows, at, high = rows[both], at[both], high[both]
            a, b = cut_pieces(seg[rows], box[rows], axis, at)
            box[rows] = np.where(high[:, None] == 1, b, a)
    return box, left


def grow(leaves: list[dict], M: int, min_fill: float) -> tuple[list[dict], int, int]:
    """Levels above ``leaves`` (ids: one path a level from the leaf up, region, seg, box, line): upward splits until no node has more than ``M`` children, and the downward splits they force. Also the height and the number of leaves split downward."""
    height, downward = 0, 0
    free = [max(x["ids"][0] for x in leaves) + 1]  # the next unused id of each level
    while len({x["ids"][height] for x in leaves}) > 1:
        work, done, free = [(1, leaves)], [], [*free, 2]
        while work:
            up, own = work.pop()
            spans: list[dict[int, list]] = [{} for _ in range(height + 1)]
            for x in own:
                for k in range(height + 1):
                    r, held = x["region"], spans[k].get(x["ids"][k])
                    spans[k][x["ids"][k]] = list(r) if held is None else [min(held[0], r[0]), min(held[1], r[1]), max(held[2], r[2]), max(held[3], r[3])]
            cut = upward_cut(np.array(list(spans[height].values()), np.int64), min_fill) if len(spans[height]) > M else None
            if cut is None:
                done += [x | {"ids": [*x["ids"], up]} for x in own]
                continue
            axis, at = cut
            straddled: list[dict[int, int]] = [{} for _ in spans]
            for k, s in enumerate(spans):
                for i, r in s.items():
                    if r[axis] < at < r[axis + 2]:
                        straddled[k][i] = free[k]
                        free[k] += 2
            sides: tuple[list, list] = ([], [])
            for x in own:
                r = x["region"]
                whole = r[axis] >= at or r[axis + 2] <= at
                parts = [int(r[axis] >= at)] if whole else [0, 1]
                held = None if whole else part(x["seg"], x["box"], axis, at)
                downward += not whole
                for side in parts:
                    y = x | {"ids": [straddled[k][i] + side if i in straddled[k] else i for k, i in enumerate(x["ids"])]}
                    if held:
                        reg = list(r)
                        reg[axis if side else axis + 2] = at
                        rows, box = held[side]
                        y |= {"region": tuple(reg), "seg": x["seg"][rows], "line": x["line"][rows], "box": box}
                    sides[side].append(y)
            work += [(free[-1], sides[0]), (free[-1] + 1, sides[1])]
            free[-1] += 2
        leaves, height = done, height + 1
    return leaves, height, downward
