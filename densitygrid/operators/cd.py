"""Cumulative density (boxes, and points as boxes without size): four corner histograms as two-dimensional prefix sums."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.grid import align, cell, for_all, with_cells
from .scan import densify, prefix_2d

#: Counts of lower-left, lower-right, upper-left and upper-right corners.
ARRAYS = ("bs", "be", "us", "ue")


def corner_histogram(boxes: DataFrame, h: int, by: tuple[str, ...] = ()) -> DataFrame:
    """``[by, ci, cj, bs, be, us, ue]`` from one scan: each box sends its four corners to one aggregate."""
    corners = [("il", "jl"), ("ih", "jl"), ("il", "jh"), ("ih", "jh")]
    rows = F.array(*[F.struct(F.col(i).alias("ci"), F.col(j).alias("cj"), *[F.lit(int(k == n)).cast("long").alias(a) for n, a in enumerate(ARRAYS)]) for k, (i, j) in enumerate(corners)])
    return with_cells(boxes, h).select(*by, F.inline(rows)).groupBy(*by, "ci", "cj").agg(*[F.sum(a).alias(a) for a in ARRAYS])


def build_cd(boxes: DataFrame, h: int, layout: str = "four") -> DataFrame:
    """``[ci, cj, bs, be, us, ue]``, cumulative. ``layout='single'`` is for points: all four arrays are the same, so one (``bs``) is kept."""
    if layout == "single":
        counts = boxes.select(cell("xl", h).alias("ci"), cell("yl", h).alias("cj")).groupBy("ci", "cj").agg(F.count("*").alias("bs"))
        return prefix_2d(densify(counts, h, ["bs"]), ["bs"])
    return prefix_2d(densify(corner_histogram(boxes, h), h, list(ARRAYS)), list(ARRAYS))


def probes(aligned: DataFrame) -> DataFrame:
    """``[qid, tag, sign, ci, cj]``: at most four lookups a window; an index below the grid reads 0 and is left out."""
    four = [(0, 1, "c", "d"), (1, -1, "a - 1", "d"), (2, -1, "c", "b - 1"), (3, 1, "a - 1", "b - 1")]
    rows = F.array(*[F.struct(F.lit(t).alias("tag"), F.lit(s).alias("sign"), F.expr(i).cast("int").alias("ci"), F.expr(j).cast("int").alias("cj")) for t, s, i, j in four])
    return aligned.select("qid", F.inline(rows)).where("ci >= 0 AND cj >= 0")


def cd_selectivity(windows: DataFrame, file: DataFrame, h: int, policy: str = "cover") -> DataFrame:
    """``[qid, est]``: starts at or below the upper edges, less those that end left of, or below, the window, plus those that do both."""
    found = probes(align(windows, h, policy)).join(file, ["ci", "cj"])
    value = F.col("bs") if "ue" not in file.columns else F.element_at(F.array(*ARRAYS), F.col("tag") + 1)
    return for_all(windows, found.groupBy("qid").agg(F.sum(F.col("sign") * value).cast("long").alias("est")), est=0)


def cd_nodes(windows: DataFrame, node_file: DataFrame, h: int, policy: str = "cover", count_root: bool = True) -> DataFrame:
    """The same estimate over the file of a tree's node boxes: nodes touched. The root is always read."""
    est = cd_selectivity(windows, node_file, h, policy)
    return est.select("qid", F.greatest("est", F.lit(int(count_root))).alias("est"))


def build_cd_levels(nodes: DataFrame, h: int) -> DataFrame:
    """One file for each tree level, by the column ``level``; sparse levels are made dense, too."""
    grid = corner_histogram(nodes, h, ("level",))
    n = 1 << h
    every = nodes.select("level").distinct().crossJoin(nodes.sparkSession.range(n * n))  # levels (a handful) times cells: the file itself
    every = every.select("level", F.expr(f"cast(id & {n - 1} as int)").alias("ci"), F.expr(f"cast(shiftright(id, {h}) as int)").alias("cj"))
    dense = every.join(grid, ["level", "ci", "cj"], "left").na.fill(0, list(ARRAYS))
    along = W.partitionBy("level", "cj").orderBy("ci").rowsBetween(W.unboundedPreceding, 0)
    up = W.partitionBy("level", "ci").orderBy("cj").rowsBetween(W.unboundedPreceding, 0)
    once = dense.select("level", "ci", "cj", *[F.sum(a).over(along).alias(a) for a in ARRAYS])
    return once.select("level", "ci", "cj", *[F.sum(a).over(up).alias(a) for a in ARRAYS])


def cd_nodes_by_level(windows: DataFrame, level_file: DataFrame, h: int, policy: str = "cover") -> DataFrame:
    """``[qid, level, est]`` of :func:`build_cd_levels`."""
    found = probes(align(windows, h, policy)).join(level_file, ["ci", "cj"])
    value = F.element_at(F.array(*ARRAYS), F.col("tag") + 1)
    return found.groupBy("qid", "level").agg(F.sum(F.col("sign") * value).cast("long").alias("est"))


def build_cd_nd(boxes: DataFrame, lows: list[str], highs: list[str], h: int) -> DataFrame:
    """Any number of dimensions: ``[c0.., s0..]``, one array for each choice of low or high corner by axis (bit k: high on axis k).

    Only cells whose coordinates all occur are kept in each axis pass' result: the grid is made dense first.
    """
    d = len(lows)
    cells = boxes.select(*[cell(c, h).alias(f"l{k}") for k, c in enumerate(lows)], *[cell(c, h).alias(f"u{k}") for k, c in enumerate(highs)])
    rows = F.array(*[F.struct(*[F.col(f"{'lu'[m >> k & 1]}{k}").alias(f"c{k}") for k in range(d)], *[F.lit(int(m == n)).cast("long").alias(f"s{n}") for n in range(1 << d)]) for m in range(1 << d)])
    axes, sums = [f"c{k}" for k in range(d)], [f"s{n}" for n in range(1 << d)]
    grid = cells.select(F.inline(rows)).groupBy(*axes).agg(*[F.sum(s).alias(s) for s in sums])
    every = boxes.sparkSession.range(1 << (h * d)).select(*[F.expr(f"cast(shiftright(id, {h * k}) & {(1 << h) - 1} as int)").alias(f"c{k}") for k in range(d)])
    grid = every.join(grid, axes, "left").na.fill(0, sums)
    for k in range(d):
        w = W.partitionBy(*[a for a in axes if a != f"c{k}"]).orderBy(f"c{k}").rowsBetween(W.unboundedPreceding, 0)
        grid = grid.select(*axes, *[F.sum(s).over(w).alias(s) for s in sums])
    return grid


def cd_selectivity_nd(windows: DataFrame, file: DataFrame, h: int, d: int) -> DataFrame:
    """``windows[qid, q0l, q0h, ...]`` in unit coordinates -> ``[qid, est]`` by 2^d lookups with alternating signs."""
    low, high = [cell(f"q{k}l", h) for k in range(d)], [cell(f"q{k}h", h) for k in range(d)]
    rows = F.array(*[F.struct(F.lit(sum(b << k for k, b in enumerate(bits))).alias("tag"), F.lit((-1) ** sum(bits)).alias("sign"), *[(low[k] - 1 if bits[k] else high[k]).alias(f"c{k}") for k in range(d)]) for bits in product((0, 1), repeat=d)])
    axes = [f"c{k}" for k in range(d)]
    asked = windows.select("qid", F.inline(rows)).where(" AND ".join(f"{a} >= 0" for a in axes))
    value = F.element_at(F.array(*[f"s{n}" for n in range(1 << d)]), F.col("tag") + 1)
    return for_all(windows, asked.join(file, axes).groupBy("qid").agg(F.sum(F.col("sign") * value).cast("long").alias("est")), est=0)


def join_size(file: DataFrame, other: DataFrame, h: int) -> DataFrame:
    """``[est]``: pairs of boxes of two datasets that overlap at cell granularity, from their cumulative file and corner histogram.

    By inclusion and exclusion the number of pairs is a sum over corners of ``other``, each with its lookup in ``file``:
    a box's upper-right corner meets starts, its lower edges shift by one and meet ends.
    """
    spots = [("ue", "bs", 0, 0, 1), ("us", "be", -1, 0, -1), ("be", "us", 0, -1, -1), ("bs", "ue", -1, -1, 1)]
    rows = F.array(*[F.struct((F.col("ci") + di).alias("ci"), (F.col("cj") + dj).alias("cj"), F.lit(k).alias("tag"), (F.col(count) * sign).alias("weight")) for k, (count, _, di, dj, sign) in enumerate(spots)])
    asked = other.select(F.inline(rows)).where("ci >= 0 AND cj >= 0 AND weight <> 0")
    value = F.element_at(F.array(*[array for _, array, *_ in spots]), F.col("tag") + 1)
    return asked.join(file, ["ci", "cj"]).agg(F.coalesce(F.sum(F.col("weight") * value), F.lit(0)).cast("long").alias("est"))
