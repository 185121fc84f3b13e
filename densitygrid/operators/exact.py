"""Exact counts by brute force: what estimates are measured against."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.grid import align, for_all, with_cells
from .model import CORNERS, overlaps
from .tally import counter

#: Windows that a nested loop join may broadcast; more take the grid.
MOST_BROADCAST = 20_000
#: Windows from which on they are counted by ranks, not by comparing every pair.
MOST_COMPARED = 100


def exact_counts(windows: DataFrame, boxes: DataFrame, method: str = "auto", h: int = 6) -> DataFrame:
    """``[qid, act]``: objects that overlap each closed window."""
    return for_all(windows, hits(windows, boxes, method, h), act=0)


def hits(windows: DataFrame, boxes: DataFrame, method: str = "auto", h: int = 6) -> DataFrame:
    """``[qid, act]`` of the windows that meet anything. ``tally`` ranks the boxes of a task instead of comparing pairs
    (see :mod:`.tally`); ``auto`` takes it for more than a few windows that may be broadcast, and else as :func:`overlapping`."""
    if method in ("auto", "tally"):
        rows = windows.select("qid", "qxl", "qyl", "qxh", "qyh").limit(MOST_BROADCAST + 1).collect() if method == "auto" else windows.select("qid", "qxl", "qyl", "qxh", "qyh").collect()
        plain = all(None not in r and r.qxl <= r.qxh and r.qyl <= r.qyh for r in rows)
        if plain and (method == "tally" or MOST_COMPARED < len(rows) <= MOST_BROADCAST):
            edges = tuple(np.array([r[k] for r in rows], dtype=float) for k in range(1, 5))
            full = boxes.select(*[F.col(c).cast("double").alias(c) for c in CORNERS]).where(" AND ".join(f"{c} IS NOT NULL" for c in CORNERS))
            parts = full.mapInArrow(counter(np.array([r.qid for r in rows], dtype=np.int64), edges), "qid long, act long")
            return parts.groupBy("qid").agg(F.sum("act").alias("act"))
        method = "nested" if len(rows) <= MOST_BROADCAST else "grid"
    return overlapping(windows, boxes, method, h).groupBy("qid").agg(F.count("*").alias("act"))


def are_few(windows: DataFrame) -> bool:
    """Whether the windows may be broadcast; counts no more of them than it must."""
    return windows.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST


def overlapping(windows: DataFrame, boxes: DataFrame, method: str = "auto", h: int = 6) -> DataFrame:
    """Pairs of a closed window and a box that meet, with the columns of both.

    ``nested`` broadcasts the windows and compares; ``grid`` joins on shared cells and tests each pair in one of them
    only, so neither side is copied whole; ``auto`` takes the first for few windows.
    """
    if method == "auto":
        method = "nested" if are_few(windows) else "grid"
    return boxes.join(F.broadcast(windows), F.expr(overlaps())) if method == "nested" else spatial_join(windows, boxes, h)


def spatial_join(windows: DataFrame, boxes: DataFrame, h: int = 6) -> DataFrame:
    """All overlapping pairs: both sides are listed in the cells they touch, and a pair counts in the cell of its lower corner.

    Both sides are sorted by cell, as the planner knows the size of neither: it would broadcast boxes by their size before they are listed.
    """
    asked = align(windows, h).join(windows, "qid")
    spread = lambda df, i, j: df.withColumn("ci", F.explode(F.sequence(*i))).withColumn("cj", F.explode(F.sequence(*j)))
    left = spread(asked, ("a", "c"), ("b", "d"))
    right = spread(with_cells(boxes, h), ("il", "ih"), ("jl", "jh"))
    return right.join(left.hint("merge"), ["ci", "cj"]).where(F.expr(overlaps())).where("ci = greatest(a, il) AND cj = greatest(b, jl)").drop("ci", "cj", "a", "b", "c", "d", "il", "jl", "ih", "jh")
