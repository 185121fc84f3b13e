"""Use of estimates: the level of a file, and the plan of a query."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import cd, metrics
from ..operators.exact import exact_counts
from ..operators.scan import coarsen, densify, prefix_2d
from .report import tagged, union_all

#: The level to take when nothing is known: 8 for points, 9 for boxes.
DEFAULT_LEVEL = {"points": 8, "boxes": 9}


def advise_level(boxes: DataFrame, windows: DataFrame, target: float = 5.0, levels: tuple[int, ...] = (5, 6, 7, 8, 9), policy: str = "cover") -> DataFrame:
    """``[h, met]`` for a known workload: the finest corner histogram is made in one scan and coarsened to the others."""
    top = max(levels)
    fine = cd.corner_histogram(boxes, top)
    arrays = list(cd.ARRAYS)
    parts = []
    for h in levels:
        file = prefix_2d(densify(coarsen(fine, top - h, arrays), h, arrays), arrays)
        parts.append(tagged(cd.cd_selectivity(windows, file, h, policy), h=h))
    report = metrics.error_report(union_all(parts), exact_counts(windows, boxes))
    return metrics.pick_level(metrics.error_summary(report, "h").withColumn("set", F.lit("all")), ["set"], target, top).select("h", "met")


def access_path(estimates: DataFrame, n_items: int, n_pages: int, page: float = 4.0, seq: float = 1.0, item: float = 0.01) -> DataFrame:
    """``estimates[qid, est_items, est_nodes]`` -> with ``cost_index``, ``cost_scan`` and ``path``: the cheaper of the two."""
    index = F.col("est_nodes") * page + F.col("est_items") * item
    scan = F.lit(n_pages * seq + n_items * item)
    return estimates.withColumns({"cost_index": F.round(index, 6), "cost_scan": F.round(scan, 6), "path": F.when(index < scan, "index").otherwise("scan")})


def range_filter(laid_out: DataFrame, ranges: DataFrame, most_ranges: int = 64) -> DataFrame:
    """Rows of a table laid out by its curve key that one window's ranges hold, as a pushed filter of intervals.

    Ranges of one window go to the driver; more than ``most_ranges`` are thinned by closing the smallest gaps, which only adds rows
    that the exact test removes.
    """
    spans = sorted((r["h_lo"], r["h_hi"]) for r in ranges.select("h_lo", "h_hi").collect())
    while len(spans) > most_ranges:
        gaps = sorted(range(len(spans) - 1), key=lambda i: spans[i + 1][0] - spans[i][1])[: max(1, len(spans) - most_ranges)]
        at = min(gaps)
        spans[at : at + 2] = [(spans[at][0], spans[at + 1][1])]
    test = F.lit(False)
    for a, b in spans:
        test = test | F.col("key").between(a, b)
    return laid_out.where(test)


def file_boxes(laid_out: DataFrame) -> DataFrame:
    """``[file, n_items, xl, yl, xh, yh]``: the boxes of a table's files, which take the place of tree leaves at scale."""
    return laid_out.groupBy(F.input_file_name().alias("file")).agg(F.count("*").alias("n_items"), F.min("xl").alias("xl"), F.min("yl").alias("yl"), F.max("xh").alias("xh"), F.max("yh").alias("yh"))
