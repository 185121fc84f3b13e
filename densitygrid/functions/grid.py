"""Grid cells and window alignment. Coordinates are in the unit square; a grid of level h has 2^h columns and rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

POLICIES = ("cover", "cover_open", "nearest")


def cell(c: str | Column, h: int) -> Column:
    """Cell number of a unit coordinate: an object on a grid line belongs to the cell above it, but for the last line."""
    c = F.col(c) if isinstance(c, str) else c
    return F.greatest(F.lit(0), F.least(F.lit((1 << h) - 1), F.floor(c * float(1 << h)))).cast("int")


def with_cells(boxes: DataFrame, h: int) -> DataFrame:
    """Cells of both corners: ``il, jl, ih, jh``."""
    return boxes.withColumns({"il": cell("xl", h), "jl": cell("yl", h), "ih": cell("xh", h), "jh": cell("yh", h)})


def _edge(v: str, h: int, policy: str, upper: bool) -> Column:
    x = F.col(v) * float(1 << h)
    if policy == "nearest":
        return F.floor(x + 0.5) - int(upper)
    if policy == "cover_open" and upper:
        return F.ceil(x) - 1
    return F.floor(x)


def align(windows: DataFrame, h: int, policy: str = "cover") -> DataFrame:
    """``[qid, a, b, c, d]``: columns a..c and rows b..d of each window; windows off the extent or without a cell are left out.

    ``cover`` takes every cell the closed window touches, ``cover_open`` leaves out the cell that the window
    only touches with its upper edge, ``nearest`` moves each edge to the closest grid line.
    """
    if policy not in POLICIES:
        raise ValueError(f"policy is one of {POLICIES}")
    last = (1 << h) - 1
    low = {n: F.greatest(F.lit(0), _edge(v, h, policy, False)) for n, v in (("a", "qxl"), ("b", "qyl"))}
    # the last grid line belongs to the last cell
    low = {n: F.when(F.col(v) <= 1, F.least(F.lit(last), e)).otherwise(e) if policy != "nearest" else e for (n, e), v in zip(low.items(), ("qxl", "qyl"), strict=True)}
    high = {n: F.least(F.lit(last), _edge(v, h, policy, True)) for n, v in (("c", "qxh"), ("d", "qyh"))}
    cut = windows.where("qxh >= 0 AND qyh >= 0 AND qxl <= 1 AND qyl <= 1").select("qid", *[e.cast("int").alias(n) for n, e in {**low, **high}.items()])
    return cut.where("a <= c AND b <= d").select("qid", "a", "b", "c", "d")


def for_all(windows: DataFrame, estimates: DataFrame, **defaults) -> DataFrame:
    """Every window once, with ``defaults`` where ``estimates`` has no row for it."""
    return windows.select("qid").join(estimates, "qid", "left").select("qid", *[F.coalesce(F.col(c), F.lit(v)).alias(c) for c, v in defaults.items()])
