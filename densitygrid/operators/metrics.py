"""Errors of estimates, their summaries, and sizes of density files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

COUNTER, KEY = 4, 8  # bytes, by assumption


def pct_err(estimate: Column, actual: Column) -> Column:
    """Percent of the actual value; null where nothing was hit, so read it beside the absolute error."""
    return F.when(actual != 0, F.abs(estimate - actual) / actual * 100)


def error_report(estimates: DataFrame, actual: DataFrame) -> DataFrame:
    """``estimates[..., qid, est]`` with ``actual[qid, act]`` -> plus ``abs_err`` and ``pct_err``."""
    both = estimates.join(actual, "qid")
    return both.withColumns({"abs_err": F.abs(F.col("est") - F.col("act")), "pct_err": pct_err(F.col("est"), F.col("act"))})


def summary_columns() -> list[Column]:
    return [
        F.count("*").alias("windows"),
        F.count_if(F.col("act") == 0).alias("no_hits"),
        F.round(F.min("pct_err"), 6).alias("min_pct"),
        F.round(F.max("pct_err"), 6).alias("max_pct"),
        F.round(F.avg("pct_err"), 6).alias("mean_pct"),
        F.round(F.sum("abs_err") / F.sum("act") * 100, 6).alias("avg_pct"),
    ]


def error_summary(report: DataFrame, *by: str) -> DataFrame:
    """For each group: smallest, largest and mean percentage, and the mean error as a share of the mean actual value (``avg_pct``)."""
    return report.groupBy(*by).agg(*summary_columns())


def error_rollup(report: DataFrame, *by: str) -> DataFrame:
    """The same with totals of each prefix of ``by``."""
    return report.rollup(*by).agg(*summary_columns())


def pick_level(summary: DataFrame, by: list[str], target: float = 5.0, fallback: int = 9) -> DataFrame:
    """The lowest level whose ``avg_pct`` is below ``target``; where none is, ``fallback``."""
    first = F.row_number().over(W.partitionBy(*by).orderBy((F.col("avg_pct") >= target), F.when(F.col("avg_pct") < target, F.col("h")).otherwise(-F.col("h"))))
    ranked = summary.withColumn("_first", first).where("_first = 1")
    return ranked.select(*by, F.when(F.col("avg_pct") < target, F.col("h")).otherwise(fallback).alias("h"), (F.col("avg_pct") < target).alias("met"))


def file_bytes(scheme: str, h: int, entries: int | None = None, n_leaves: int | None = None) -> int:
    """Logical size: DH one counter a cell; compressed, a key and a counter an entry; one bucket a leaf: two keys and a counter;
    ID two counters a cell, for data and for nodes; CD four counters a cell, for data and for nodes."""
    cells = 1 << (2 * h)
    return {"dh": cells * COUNTER, "dhc": (entries or 0) * (2 * KEY + COUNTER), "ndh": (n_leaves or 0) * (2 * KEY + COUNTER), "id": 2 * 2 * cells * COUNTER, "cd": 2 * 4 * cells * COUNTER}[scheme]


def tree_bytes(n_items: int, n_nodes: int) -> int:
    """Items and inner entries with a box of doubles and a pointer each."""
    return (n_items + n_nodes) * (4 * 8 + KEY)
