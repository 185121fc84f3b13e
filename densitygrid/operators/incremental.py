"""Incremental density (boxes): per cell, how many bottom edges and how many top edges cross it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.grid import align, for_all, with_cells
from .scan import densify


def build_id(boxes: DataFrame, h: int) -> DataFrame:
    """``[ci, cj, ds, de]`` for all cells: +1 where an edge starts and -1 after its end, summed along the row. A box is never spread over its columns."""
    ends = F.array(*[F.struct(i.alias("ci"), F.col(j).alias("cj"), F.lit(s if k == 0 else 0).cast("long").alias("ds"), F.lit(s if k else 0).cast("long").alias("de")) for k, j in enumerate(("jl", "jh")) for s, i in ((1, F.col("il")), (-1, F.col("ih") + 1))])
    steps = with_cells(boxes, h).select(F.inline(ends)).where(f"ci < {1 << h}").groupBy("ci", "cj").agg(F.sum("ds").alias("ds"), F.sum("de").alias("de"))
    along = W.partitionBy("cj").orderBy("ci").rowsBetween(W.unboundedPreceding, 0)
    return densify(steps, h, ["ds", "de"]).select("ci", "cj", F.sum("ds").over(along).alias("ds"), F.sum("de").over(along).alias("de"))


def _by_column(cells: DataFrame, first: Column) -> DataFrame:
    """Cell windows, one row for each column from ``first`` to the last."""
    return cells.withColumn("ci", F.explode(F.sequence(first, "c")))


def id_selectivity(windows: DataFrame, file: DataFrame, h: int, policy: str = "cover") -> DataFrame:
    """``[qid, est]``: boxes that start in the window's columns up to its last row, less those that end before its first.

    A row's count is its first cell plus all increases along it, so edges that abut are taken for one longer edge.
    A window is listed in its columns and joined by them, so neither side need be small; the work is the slice of the file that each one reads.
    """
    slices = file.join(_by_column(align(windows, h, policy), F.col("a")), "ci").where("cj <= d")
    along = W.partitionBy("qid", "cj").orderBy("ci")
    grown = lambda v: F.greatest(F.col(v) - F.coalesce(F.lag(v).over(along), F.lit(0)), F.lit(0))
    steps = slices.select("qid", "cj", "b", grown("ds").alias("rs"), grown("de").alias("re"))
    total = steps.groupBy("qid").agg((F.sum("rs") - F.sum(F.when(F.col("cj") < F.col("b"), F.col("re")).otherwise(0))).cast("long").alias("est"))
    return for_all(windows, total, est=0)


def abutting_loss(boxes: DataFrame, windows: DataFrame, h: int, policy: str = "cover") -> DataFrame:
    """``[qid, lost]``: bottom edges that the row counts miss: where one edge ends in the column before another starts."""
    edges = with_cells(boxes, h)
    starts = edges.groupBy(F.col("il").alias("ci"), F.col("jl").alias("cj")).agg(F.count("*").alias("s"))
    ends = edges.groupBy((F.col("ih") + 1).alias("ci"), F.col("jl").alias("cj")).agg(F.count("*").alias("e"))
    meet = starts.join(ends, ["ci", "cj"]).select("ci", "cj", F.least("s", "e").alias("lost"))
    hit = meet.join(_by_column(align(windows, h, policy).where("c > a"), F.col("a") + 1), "ci").where("cj <= d")
    return for_all(windows, hit.groupBy("qid").agg(F.sum("lost").alias("lost")), lost=0)
