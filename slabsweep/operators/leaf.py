"""Meetings inside one leaf, in memory, with work in proportion to its rows and its output.

The sweep in small: positions of the sorted x axis form a binary tree, a row with an x range goes to the nodes that
cover it, a row with one x to all its ancestors, and on every level the meetings of a row are consecutive
ranks of the other side's y order. Whole columns are handled at once.
"""

from __future__ import annotations

import numpy as np

CHUNK = 1 << 20


def _bisect(keys: np.ndarray, lo: np.ndarray, hi: np.ndarray, x: np.ndarray, after: bool) -> np.ndarray:
    lo, hi = lo.copy(), hi.copy()
    while (open_ := lo < hi).any():
        mid = (lo + hi) // 2
        at = keys[np.minimum(mid, len(keys) - 1)]
        up = at <= x if after else at < x
        lo, hi = np.where(open_ & up, mid + 1, lo), np.where(open_ & ~up, mid, hi)
    return lo


def levels(x1: np.ndarray, x2: np.ndarray, x: np.ndarray):
    """For every level: rows of the range side with their node, and the node of every row of the other side."""
    order = np.argsort(x, kind="stable")
    size = 1 << max(0, int(len(x) - 1).bit_length())
    lo = np.searchsorted(x[order], x1, "left") + size
    hi = np.maximum(np.searchsorted(x[order], x2, "right") + size, lo)
    place = np.empty(len(x), np.int64)
    place[order] = np.arange(len(x)) + size
    while (lo < hi).any():
        left, right = np.flatnonzero((lo < hi) & (lo & 1 == 1)), np.flatnonzero((lo < hi) & (hi & 1 == 1))
        yield np.concatenate((left, right)), np.concatenate((lo[left], hi[right] - 1)), place
        lo, hi, place = (lo + (lo & 1)) >> 1, (hi - (hi & 1)) >> 1, place >> 1


def _ranges(node: np.ndarray, y: np.ndarray, at: np.ndarray, y1: np.ndarray, y2: np.ndarray):
    """The order of rows by (node, y) and, for each asking row, its consecutive ranks."""
    order = np.lexsort((y, node))
    node, y = node[order], y[order]
    first, last = np.searchsorted(node, at, "left"), np.searchsorted(node, at, "right")
    a = _bisect(y, first, last, y1, False)
    return order, a, np.maximum(_bisect(y, a, last, y2, True), a)


def meetings(a: tuple[np.ndarray, ...], b: tuple[np.ndarray, ...]):
    """``a`` = (x1, x2, y1, y2), ``b`` = (x, y1, y2), one of both with y1 = y2 throughout.

    Yields ``(asker, order, low, high, a asks)`` a level: asker k meets rows ``order[low[k]:high[k]]`` of the other side.
    """
    x1, x2, ay1, ay2 = a
    x, by1, by2 = b
    if not len(x1) or not len(x):
        return
    flat = bool((ay1 == ay2).all())  # horizontals: the other side asks
    for rows, node, place in levels(x1, x2, x):
        if not len(rows):
            continue
        if flat:
            order, lo, hi = _ranges(node, ay1[rows], place, by1, by2)
            yield np.arange(len(x)), rows[order], lo, hi, False
        else:
            order, lo, hi = _ranges(place, by1, node, ay1[rows], ay2[rows])
            yield rows, order, lo, hi, True


def pairs(a, b):
    """Chunks ``(rows of a, rows of b)`` of all meetings."""
    for asker, order, lo, hi, a_asks in meetings(a, b):
        n = hi - lo
        ends = np.cumsum(n)
        at = 0
        while at < len(n):
            base = ends[at - 1] if at else 0
            stop = max(at + 1, int(np.searchsorted(ends, base + CHUNK, "right")))
            m = n[at:stop]
            if m.sum():
                who = np.repeat(asker[at:stop], m)
                offset = np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m)
                met = order[np.repeat(lo[at:stop], m) + offset]
                yield (who, met) if a_asks else (met, who)
            at = stop


def counts(a, b) -> tuple[np.ndarray, np.ndarray]:
    """Meetings of every row of both sides, not enumerated."""
    of_a, of_b = np.zeros(len(a[0]), np.int64), np.zeros(len(b[0]), np.int64)
    for asker, order, lo, hi, a_asks in meetings(a, b):
        step = np.bincount(lo, minlength=len(order) + 1) - np.bincount(hi, minlength=len(order) + 1)
        met = np.cumsum(step)[: len(order)]
        mine, other = (of_a, of_b) if a_asks else (of_b, of_a)
        np.add.at(mine, asker, hi - lo)
        np.add.at(other, order, met)
    return of_a, of_b
