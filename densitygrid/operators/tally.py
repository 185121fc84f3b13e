"""Exact counts of boxes that meet each of many windows, without comparing every pair.

With ordered corners, a box misses a window if it ends left of it, or below it, so the hits are four counts of points
below a corner, with alternating signs. A chunk of points is ranked along both axes and counted in blocks of
ranks; a window then reads one sum and looks through one block along each axis.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle

#: Boxes that are ranked at once, and windows that look through their blocks at once.
CHUNK, SLICE = 1 << 19, 1024


def below(u_order: np.ndarray, v_order: np.ndarray, r: np.ndarray, p: np.ndarray) -> np.ndarray:
    """For each (r, p): points among the first r along one axis and the first p along the other; orders are the points' numbers, sorted."""
    m = len(u_order)
    rank = np.empty(m, dtype=np.int64)
    v_rank, u_rank = rank, rank.copy()
    v_rank[v_order] = np.arange(m)
    u_rank[u_order] = np.arange(m)
    by_u, by_v = v_rank[u_order], u_rank[v_order]
    bits = max(1, (m.bit_length() + 1) // 2)
    size, blocks = 1 << bits, (m >> bits) + 1
    table = np.zeros((blocks + 1, blocks + 1), dtype=np.int64)
    table[1:, 1:] = np.bincount((np.arange(m) >> bits) * blocks + (by_u >> bits), minlength=blocks * blocks).reshape(blocks, blocks).cumsum(0).cumsum(1)
    out = table[r >> bits, p >> bits]
    steps = np.arange(size)
    for at in range(0, len(r), SLICE):
        a, b = r[at : at + SLICE, None], p[at : at + SLICE, None]
        a0, b0 = a >> bits << bits, b >> bits << bits
        rest = a0 + steps
        out[at : at + SLICE] += ((rest < a) & (by_u[np.minimum(rest, m - 1)] < b)).sum(1)
        rest = b0 + steps
        out[at : at + SLICE] += ((rest < b) & (by_v[np.minimum(rest, m - 1)] < a0)).sum(1)
    return out


def hits(boxes: tuple[np.ndarray, ...], windows: tuple[np.ndarray, ...]) -> np.ndarray:
    """Boxes (xl, yl, xh, yh) that each closed window meets; boxes whose corners are not in order are compared one by one, NaN as the largest number."""
    ordered = (boxes[0] <= boxes[2]) & (boxes[1] <= boxes[3])
    qxl, qyl, qxh, qyh = windows
    out = np.zeros(len(qxl), dtype=np.int64)
    if not ordered.all():
        for xl, yl, xh, yh in zip(*(c[~ordered] for c in boxes), strict=True):
            out += (xl <= qxh) & ~(xh < qxl) & (yl <= qyh) & ~(yh < qyl)
        boxes = tuple(c[ordered] for c in boxes)
    if not len(boxes[0]):
        return out
    order = [np.argsort(c, kind="stable") for c in boxes]
    first = [c[o] for c, o in zip(boxes, order, strict=True)]
    left, low = (np.searchsorted(first[k], w, "right") for k, w in ((0, qxh), (1, qyh)))
    right, high = (np.searchsorted(first[k], w, "left") for k, w in ((2, qxl), (3, qyl)))
    return out + below(order[0], order[1], left, low) - below(order[2], order[1], right, low) - below(order[0], order[3], left, high) + below(order[2], order[3], right, high)


def counter(qid: np.ndarray, windows: tuple[np.ndarray, ...]):
    """The task: batches of boxes -> one batch of (qid, act) for the windows that were met."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, kept, n = np.zeros(len(qid), dtype=np.int64), [], 0
        for b in batches:
            kept.append([c.to_numpy(zero_copy_only=False) for c in b.columns])
            n += b.num_rows
            if n >= CHUNK:
                total += hits(tuple(np.concatenate(c) for c in zip(*kept, strict=True)), windows)
                kept, n = [], 0
        if n:
            total += hits(tuple(np.concatenate(c) for c in zip(*kept, strict=True)), windows)
        met = total > 0
        yield pa.RecordBatch.from_arrays([pa.array(qid[met]), pa.array(total[met])], ["qid", "act"])

    return run


# executors need not be able to import this package
cloudpickle.register_pickle_by_value(sys.modules[__name__])
